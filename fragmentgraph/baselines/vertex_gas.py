"""Vertex-centric gather, apply, scatter (synchronous): a woken node reads all its in-neighbours again."""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

from ..model import Graph
from ..storage import discard, stash
from .common import Outcome, candidates, lost_bits
from .gather import gather_rounds


def _min_rounds(arcs: DataFrame, start: DataFrame, add_weight: bool, max_rounds: int) -> Outcome:
    state = stash(start.withColumn("hot", F.col("value").isNotNull()), "vg")
    reads, k = 0, 0
    while k < max_rounds:
        k += 1
        woken = arcs.join(state.where("hot").select(F.col("node").alias("src")), "src", "left_semi").select("dst").distinct()
        gather = arcs.join(woken, "dst", "left_semi").join(state.select(F.col("node").alias("src"), "value"), "src")
        value = F.col("value") + F.col("weight") if add_weight else F.col("value")
        got = gather.groupBy("dst").agg(F.min(value).alias("m"), F.count(F.lit(1)).alias("n"))
        better = F.col("m").isNotNull() & (F.col("value").isNull() | (F.col("m") < F.col("value")))
        nxt = state.drop("hot").join(got.withColumnRenamed("dst", "node"), "node", "left")
        nxt = stash(nxt.select("node", F.when(better, F.col("m")).otherwise(F.col("value")).alias("value"), F.coalesce(better, F.lit(False)).alias("hot"), F.coalesce("n", F.lit(0)).alias("n")), "vg")
        row = nxt.agg(F.sum("n"), F.count_if("hot")).first()
        reads += row[0] or 0
        discard(state)
        state = nxt.drop("n")
        state._stash_path = nxt._stash_path
        if not row[1]:
            break
    return Outcome(state.select("node", "value"), k, reads)


def sssp(g: Graph, source: int, max_rounds: int = 10_000) -> Outcome:
    start = g.vertices().select(F.col("id").alias("node"), F.when(F.col("id") == source, F.lit(0).cast("long")).alias("value"))
    return _min_rounds(stash(g.arcs(), "arcs"), start, True, max_rounds)


def cc(g: Graph, max_rounds: int = 10_000) -> Outcome:
    start = g.vertices().select(F.col("id").alias("node"), F.col("id").alias("value"))
    return _min_rounds(stash(g.arcs(), "arcs"), start, False, max_rounds)


def sim(g: Graph, pattern, max_rounds: int = 10_000) -> Outcome:
    """Every candidate reads the bits of all its successors each round."""
    arcs = stash(g.arcs().select("src", "dst").distinct(), "arcs")
    mask = candidates(g, pattern).groupBy("v").agg(F.bit_or(F.expr("shiftleft(1L, u)")).alias("mask"))
    mask, k, reads = stash(mask, "mask"), 0, 0
    while k < max_rounds:
        k += 1
        have = arcs.join(mask.select(F.col("v").alias("dst"), "mask"), "dst").groupBy("src").agg(F.bit_or("mask").alias("have"), F.count(F.lit(1)).alias("n"))
        j = mask.join(have.withColumnRenamed("src", "v"), "v", "left").withColumn("have", F.coalesce("have", F.lit(0).cast("long")))
        keep = F.col("mask")
        for u in range(len(pattern.labels)):
            need = 0
            for a, w in pattern.edges:
                if a == u:
                    need |= 1 << w
            if need:
                keep = F.when((F.col("have").bitwiseAND(F.lit(need))) != need, keep.bitwiseAND(F.lit(~(1 << u)))).otherwise(keep)
        nxt = stash(j.select("v", keep.alias("mask"), (keep != F.col("mask")).alias("hot"), F.coalesce("n", F.lit(0)).alias("n")), "mask")
        row = nxt.agg(F.sum("n"), F.count_if("hot")).first()
        reads += row[0] or 0
        mask = nxt.where("mask <> 0").select("v", "mask")
        if not row[1]:
            break
    u = F.explode(F.sequence(F.lit(0), F.lit(len(pattern.labels) - 1))).alias("u")
    alive = mask.select("v", "mask", u).where("shiftright(mask, u) & 1 = 1").select("u", "v")
    return Outcome(lost_bits(alive, pattern), k, reads)


def cf(ratings: DataFrame, k: int = 8, gamma: float = 0.002, lam: float = 0.05, rounds: int = 10) -> Outcome:
    """Gather gradient sums at every node, then apply the step."""
    return gather_rounds(ratings, k, gamma, lam, rounds)


