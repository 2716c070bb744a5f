"""Answers kept up to date as edges come and go."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, functions as F

from . import fragments
from .baselines.star_components import star_components
from .model import FragmentedGraph, Graph
from .programs.factorize import FactorQuery, factorize
from .programs.paths import PathQuery, ShortestPaths
from .programs.simulation import Pattern, Simulation, coded, whole_matches
from .runtime.rounds import run
from .storage import stash


@dataclass
class Refreshed:
    """The new answer, what changed in it, and whether the old one had to be given up."""

    df: DataFrame
    changed: DataFrame
    rounds: int
    fallback: bool = False


def apply(g: Graph, delta: DataFrame) -> Graph:
    """``delta(op, src, dst, weight)``: inserts added, deletes and reweights taken out first."""
    gone = delta.where("op <> 'insert'").select("src", "dst")
    if not g.directed:
        gone = gone.union(gone.select("dst", "src"))
    kept = g.edges.join(gone.distinct(), ["src", "dst"], "left_anti").select("src", "dst", "weight")
    new = delta.where("op <> 'delete'").select("src", "dst", "weight")
    return Graph(kept.union(new), g.directed, g.nodes)


def _changes(old: DataFrame, new: DataFrame, key: str, value: str) -> DataFrame:
    o = old.select(key, F.col(value).alias("old"))
    n = new.select(key, F.col(value).alias("new"))
    return n.join(o, key, "full").where(~F.col("old").eqNullSafe(F.col("new")))


def components_insert(old: DataFrame, new_edges: DataFrame) -> Refreshed:
    """``old(node, cid)`` and inserted edges: only the labels of joined components move."""
    ends = new_edges.select(F.col("src").alias("a"), F.col("dst").alias("b"))
    e = ends.join(old.toDF("a", "ca"), "a", "left").join(old.toDF("b", "cb"), "b", "left")
    ties = stash(e.select(F.coalesce("ca", "a").alias("a"), F.coalesce("cb", "b").alias("b")), "ties")
    joined = stash(star_components(ties), "joined")
    moved = old.join(joined.toDF("cid", "to"), "cid", "left").select("node", F.coalesce("to", "cid").alias("cid"))
    fresh = joined.join(old.select("node"), "node", "left_anti").select("node", F.col("component").alias("cid"))
    df = stash(moved.union(fresh), "cc")
    return Refreshed(df, _changes(old, df, "node", "cid"), 1)


def paths_insert(fg: FragmentedGraph, old: DataFrame, new_edges: DataFrame, source: int) -> Refreshed:
    """``fg`` holds the grown graph; the search goes on from the ends of new edges only.

    The state is the old distances; mail is dist(a) + w for each new edge that improves on dist(b).
    """
    import pickle

    import numpy as np
    import pyarrow as pa

    from .fragments import opened
    from .programs.paths import FAR
    from .runtime.rounds import homes

    arcs = new_edges.select("src", "dst", "weight")
    if not fg.graph.directed:
        arcs = arcs.union(arcs.select("dst", "src", "weight"))
    d = old.select("node", "dist")
    better = arcs.join(d.toDF("src", "ds"), "src").where("ds is not null").join(d.toDF("dst", "dd"), "dst", "left")
    better = better.withColumn("value", F.col("ds") + F.col("weight")).where("dd is null or value < dd").groupBy(F.col("dst").alias("node")).agg(F.min("value").alias("value"))
    mail = better.join(fg.owners, "node").select("fid", F.lit(0).alias("q"), "node", F.col("value").cast("long"))
    everywhere = fg.owners.union(fg.holders.where("not owner").select("node", "fid"))
    known = everywhere.join(d, "node").where("dist is not null").groupBy("fid").agg(F.collect_list(F.struct("node", "dist")).alias("known"))

    def seed(batches):
        for b in batches:
            for i in range(len(b)):
                frag = opened(b.column("file")[i].as_py())
                dist = np.full((1, len(frag)), FAR, np.int64)
                rows = b.column("known")[i].values
                if rows is not None and len(rows):
                    dist[0, frag.find(rows.field(0).to_numpy())] = rows.field(1).to_numpy()
                yield pa.record_batch([pa.array([frag.fid], pa.int32()), pa.array([pickle.dumps((dist,), protocol=5)], pa.binary())], names=["fid", "state"])

    state = stash(homes(fg)[0].join(known, "fid", "left").mapInArrow(seed, "fid int, state binary"), "state")
    r = run(fg, ShortestPaths(), PathQuery((source,)), start=(state, stash(mail, "mail")))
    df = r.df.select("node", "dist")
    return Refreshed(df, _changes(old, df, "node", "dist"), r.rounds)


def paths_delete(fg: FragmentedGraph, old: DataFrame, source: int) -> Refreshed:
    """Deletions break the order of distances: solved again on the reduced graph, and said so."""
    r = run(fg, ShortestPaths(), PathQuery((source,)))
    df = r.df.select("node", "dist")
    return Refreshed(df, _changes(old, df, "node", "dist"), r.rounds, True)


def simulation_delete(fg: FragmentedGraph, before: DataFrame, pattern: Pattern) -> Refreshed:
    """``fg`` lacks the deleted edges; ``before(u, v)`` bounds the new answer, so work starts there.

    Candidates outside the old answer are dropped before the first round.
    """
    alive = before.select(F.col("v").alias("id")).distinct()
    g = fg.graph
    nodes = g.vertices().join(alive, "id", "left_semi")
    e = g.edges.join(alive.withColumnRenamed("id", "src"), "src", "left_semi").join(alive.withColumnRenamed("id", "dst"), "dst", "left_semi")
    small = Graph(e, True, nodes)
    part = fragments.build(small, fg.owners.join(alive.withColumnRenamed("id", "node"), "node", "left_semi"), fg.m)
    r = run(part, Simulation(), coded(part, [pattern]))
    df = whole_matches(r.df, [pattern]).select("u", "v")
    gone = before.select("u", "v").exceptAll(df).withColumn("op", F.lit("lost"))
    return Refreshed(df, gone, r.rounds)


def factors_insert(old: DataFrame, new: DataFrame, query: FactorQuery, m: int = 4) -> Refreshed:
    """``old(node, f)`` and new ratings ``(src, dst, rating)``: steps on the new ratings only, from the old vectors.

    The new ratings alone are dealt to fragments; every node's old vector is its
    first mail.  Nodes not seen before start anew.  Only touched vectors change.
    """
    import pickle

    import numpy as np
    import pyarrow as pa

    from . import partition
    from .fragments import opened
    from .programs.factorize import Factorize, initial
    from .runtime.rounds import homes

    g = Graph(new.select("src", "dst", F.col("rating").alias("weight")), True)
    fg = fragments.build(g, partition.by_hash(g, m), m)

    def begin(batches):
        for b in batches:
            for file in b.column("file").to_pylist():
                frag = opened(file)
                state = (initial(frag.nodes, query.k), np.zeros(len(frag), np.int64), 0.0)
                yield pa.record_batch([pa.array([frag.fid], pa.int32()), pa.array([pickle.dumps(state, protocol=5)], pa.binary())], names=["fid", "state"])

    state = stash(homes(fg)[0].mapInArrow(begin, "fid int, state binary"), "state")
    everywhere = fg.owners.select("node", "fid").union(fg.holders.where("not owner").select("node", "fid"))
    known = everywhere.join(old.select("node", "f"), "node", "left")
    mail = known.select("fid", F.lit(0).alias("q"), "node", F.struct(F.lit(0).cast("long").alias("t"), F.lit(0).cast("long").alias("o"), "f").alias("value"))
    r = run(fg, Factorize(), query, max_rounds=query.max_rounds, start=(state, stash(mail, "mail")), history=False)
    moved = stash(r.df.select("node", "f"), "moved")
    df = old.select("node", "f").join(moved.select("node"), "node", "left_anti").union(moved)
    changed = moved.withColumnRenamed("f", "new").join(old.select("node", F.col("f").alias("old")), "node", "left")
    return Refreshed(df, changed, r.rounds)


def append(path: str, new_edges: DataFrame) -> None:
    """Append arcs of known nodes to a saved store; the fragments that they touch are packed again.

    A store's tables are written under a new version, and the version is switched last.
    """
    spark = new_edges.sparkSession
    fg = fragments.load(spark, path)
    e = new_edges.join(fg.owners.toDF("src", "fs"), "src").join(fg.owners.toDF("dst", "fd"), "dst")
    e = stash(e.select("src", "dst", "weight", "fs", "fd"), "arcs")
    cut = e.where("fs <> fd")
    local = fg.local.union(e.select(F.col("fs").alias("fid"), "src", "dst", "weight", F.lit(False))).union(cut.select("fd", "src", "dst", "weight", F.lit(True)))
    ends = cut.select(F.col("dst").alias("node"), F.col("fs").alias("fid"), F.lit(False).alias("owner")).union(cut.select("dst", "fd", F.lit(True)))
    holders = stash(fg.holders.select("node", "fid", "owner").union(ends).distinct(), "holders")
    # A new border node changes its mark in all fragments that hold it.
    near = holders.join(cut.select(F.col("dst").alias("node")).distinct(), "node", "left_semi").select("fid")
    touched = stash(e.select(F.col("fs").alias("fid")).union(near).distinct(), "touched")
    some = F.broadcast(touched)  # a row for each fragment
    own, copies = fg.owners.join(some, "fid", "left_semi"), holders.where("not owner").join(some, "fid", "left_semi").select("node", "fid")
    work = local.where("not is_copy").join(some, "fid", "left_semi").select("fid", "src", "dst", "weight")
    again = fragments.packed_rows(own.select("node", "fid"), copies, holders.join(some, "fid", "left_semi"), fragments.coded_nodes(fg.graph, fg.labels), work, fg.m)
    fg.packed = stash(fg.packed.join(some, "fid", "left_anti").unionByName(again), "packed")
    fg.local, fg.holders = local, holders
    fg.graph = Graph(fg.graph.edges.select("src", "dst", "weight").union(new_edges.select("src", "dst", "weight")), True, fg.graph.nodes)
    fragments.save(fg, path)
