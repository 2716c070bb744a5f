"""Block-centric baseline: blocks play vertices, solved locally and from scratch each round."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window, functions as F

from .. import fragments, partition
from ..model import Graph
from ..programs.components import Components
from ..programs.factorize import FactorQuery, Factorize
from ..programs.paths import PathQuery, ShortestPaths
from ..programs.simulation import Simulation, coded, whole_matches
from ..runtime.rounds import run
from ..storage import stash
from .common import Outcome


def blocks(g: Graph, sample: int = 64):
    """Voronoi blocks, each a unit of its own that gets mail and is solved anew; and the blocks of the nodes."""
    v = stash(partition.voronoi(g, sample), "blocks")
    names = v.select("block").distinct()
    # A number for each block; there are as many as seeds and small components.
    number = names.withColumn("fid", F.row_number().over(Window.orderBy("block")) - 1)
    owners = v.join(number, "block").select("node", "fid")
    owners._whole = True
    m = names.count()
    return fragments.build(g, owners, m, min(m, g.edges.sparkSession.sparkContext.defaultParallelism)), v


def _outcome(r, df: DataFrame) -> Outcome:
    return Outcome(df, r.rounds, sum(x["mail_rows"] for x in r.metrics))


def sssp(g: Graph, source: int, sample: int = 64) -> Outcome:
    fg, _ = blocks(g, sample)
    r = run(fg, ShortestPaths(), PathQuery((source,)), incremental=False)
    return _outcome(r, r.df.select("node", F.col("dist").alias("value")))


def cc(g: Graph, sample: int = 64, precomputed: bool = False) -> Outcome:
    if precomputed:
        # The partitioner already made connected blocks; only blocks are joined.
        v = stash(partition.voronoi(g), "blocks")
        ties = g.edges.join(v.toDF("src", "a"), "src").join(v.toDF("dst", "b"), "dst").where("a <> b").select("a", "b").distinct()
        from .star_components import star_components

        joined = stash(star_components(ties), "blocks")
        low = v.join(joined.toDF("block", "c"), "block", "left").select("node", F.coalesce("c", "block").alias("c"))
        name = low.groupBy("c").agg(F.min("node").alias("value"))
        return Outcome(low.join(name, "c").select("node", "value"), 1, ties.count())
    fg, _ = blocks(g, sample)
    r = run(fg, Components(), None, incremental=False)
    return _outcome(r, r.df.select("node", F.col("cid").alias("value")))


def sim(g: Graph, pattern, sample: int = 64) -> Outcome:
    fg, _ = blocks(g, sample)
    r = run(fg, Simulation(), coded(fg, [pattern]), incremental=False)
    return _outcome(r, whole_matches(r.df, [pattern]).select("u", "v"))


def cf(ratings: DataFrame, query: FactorQuery | None = None, sample: int = 64) -> Outcome:
    g = Graph(ratings.select("src", "dst", F.col("rating").alias("weight")), True)
    fg, _ = blocks(g, sample)
    query = query or FactorQuery()
    r = run(fg, Factorize(), query, max_rounds=query.max_rounds, incremental=False, history=False)
    return _outcome(r, r.df.select("node", "f"))
