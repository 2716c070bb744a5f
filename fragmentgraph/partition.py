"""Strategies that deal nodes (edge-cut) or edges (vertex-cut) to fragments."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window, functions as F

from .baselines.star_components import star_components
from .model import FragmentedGraph, Graph
from .storage import discard, stash


def _by_id(g: Graph, fid_of) -> DataFrame:
    """Owners that follow from the id alone; ``fragments.build`` then deals edges without a join."""
    out = g.vertices().select(F.col("id").alias("node"), fid_of("id").alias("fid"))
    out._fid_of = fid_of
    return out


def by_hash(g: Graph, m: int) -> DataFrame:
    return _by_id(g, lambda c: F.pmod(F.xxhash64(c), F.lit(m)).cast("int"))


def by_modulo(g: Graph, m: int) -> DataFrame:
    """Key modulo m: a stand-in for the hash that SQL engines share."""
    return _by_id(g, lambda c: F.pmod(F.col(c) % (1 << 40), F.lit(m)).cast("int"))


def by_range(g: Graph, m: int) -> DataFrame:
    """Equal widths of the id range of each kind: neighbours by id stay together."""
    v = g.vertices().select(F.col("id").alias("node"), F.shiftright("id", 40).alias("kind"), (F.col("id") % (1 << 40)).alias("key"))
    span = v.groupBy("kind").agg(F.min("key").alias("lo"), F.max("key").alias("hi"))
    j = v.join(F.broadcast(span), "kind")  # a row for each kind of node
    return j.select("node", F.expr(f"cast(((key - lo) * {m}) div (hi - lo + 1) as int)").alias("fid"))


def from_column(nodes: DataFrame, fid: Column) -> DataFrame:
    return nodes.select(F.col("id").alias("node"), fid.cast("int").alias("fid"))


def by_label_propagation(g: Graph, m: int, rounds: int = 5, slack: float = 0.1) -> DataFrame:
    """Start from ranges; nodes move to the part most of their neighbours are in, within a capacity."""
    arcs = stash(g.edges.select("src", "dst").union(g.edges.select("dst", "src")).distinct(), "arcs")
    owners = stash(by_range(g, m), "owners")
    n = owners.count()
    cap = int(n / m * (1 + slack)) + 1
    for _ in range(rounds):
        votes = arcs.join(owners.withColumnRenamed("node", "dst"), "dst").groupBy("src", "fid").agg(F.count(F.lit(1)).alias("n"))
        best = votes.withColumn("r", F.row_number().over(Window.partitionBy("src").orderBy(F.col("n").desc(), "fid"))).where("r = 1")
        wish = owners.join(best.select(F.col("src").alias("node"), F.col("fid").alias("to"), "n"), "node", "left")
        wish = wish.withColumn("to", F.coalesce("to", "fid"))
        # Stayers come first; newcomers, the best connected first, fill what is free.
        # Ranks come from counts per (part, strength class), not from a sort of a whole part.
        load = wish.where("to = fid").groupBy("fid").agg(F.count(F.lit(1)).alias("kept"))
        move = wish.where("to <> fid").join(F.broadcast(load.withColumnRenamed("fid", "to")), "to", "left")
        lane = F.pmod(F.xxhash64("node"), F.lit(16))
        w = Window.partitionBy("to", lane).orderBy(F.col("n").desc(), "node")
        ok = move.withColumn("r", F.row_number().over(w)).withColumn("in", F.col("r") * 16 <= F.lit(cap) - F.coalesce("kept", F.lit(0)))
        nxt = wish.where("to = fid").select("node", "fid").union(ok.select("node", F.when(F.col("in"), F.col("to")).otherwise(F.col("fid")).alias("fid")))
        nxt = stash(nxt, "owners")
        discard(owners)
        owners = nxt
    return owners


def voronoi(g: Graph, sample: int = 64, rounds: int = 30, seed: int = 17) -> DataFrame:
    """Blocks around sampled seeds by multi-source search; what no seed reaches forms blocks by component."""
    arcs = stash(g.edges.select("src", "dst").union(g.edges.select("dst", "src")).distinct(), "arcs")
    v = g.vertices().select(F.col("id").alias("node"))
    block = v.select("node", F.when(F.pmod(F.xxhash64("node", F.lit(seed)), F.lit(sample)) == 0, F.col("node")).alias("block"))
    block = stash(block, "blocks")
    for _ in range(rounds):
        front = block.where("block is not null").join(arcs, F.col("node") == F.col("src")).groupBy("dst").agg(F.min("block").alias("b"))
        nxt = block.join(front.withColumnRenamed("dst", "node"), "node", "left").select("node", F.coalesce("block", "b").alias("block"))
        nxt = stash(nxt, "blocks")
        left = nxt.where("block is null").count(), block.where("block is null").count()
        discard(block)
        block = nxt
        if left[0] in (0, left[1]):
            break
    rest = block.where("block is null").select("node")
    inner = arcs.join(rest.withColumnRenamed("node", "src"), "src", "left_semi").join(rest.withColumnRenamed("node", "dst"), "dst", "left_semi")
    comp = star_components(inner.select(F.col("src").alias("a"), F.col("dst").alias("b")))
    out = block.join(comp, "node", "left").select("node", F.coalesce("block", "component", "node").alias("block"))
    return out


def vertex_cut(g: Graph, m: int, scheme: str = "grid", portable: bool = False) -> DataFrame:
    """``src, dst, weight, fid``: each arc in one fragment, both directions of an edge together."""
    num = (lambda c: F.col(c) % (1 << 40)) if portable else (lambda c: F.xxhash64(c))
    a, b = F.least("src", "dst"), F.greatest("src", "dst")
    arcs = g.arcs().withColumns({"a": a, "b": b})
    if scheme == "grid":
        side = max(1, int(m**0.5))
        fid = F.pmod(num("a"), F.lit(side)) * side + F.pmod(num("b"), F.lit(side))
    else:
        fid = F.pmod(F.xxhash64("a", "b"), F.lit(m))
    return arcs.select("src", "dst", "weight", fid.cast("int").alias("fid"))


def quality(fg: FragmentedGraph) -> DataFrame:
    """Per fragment: nodes, edges, cut edges and border nodes."""
    own = fg.owners.groupBy("fid").agg(F.count(F.lit(1)).alias("nodes"))
    e = fg.local.where("not is_copy").groupBy("fid").agg(F.count(F.lit(1)).alias("edges"))
    c = fg.local.where("is_copy").groupBy("fid").agg(F.count(F.lit(1)).alias("cut_in"))
    b = fg.holders.groupBy("fid").agg(F.count_if("owner").alias("border_owned"), F.count_if(~F.col("owner")).alias("copies"))
    out = own
    for x in (e, c, b):
        out = out.join(x, "fid", "left")
    return out.na.fill(0)
