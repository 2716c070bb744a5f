"""Vertex-centric message passing: only changed nodes send, one hop a round, combined per receiver."""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

from ..model import Graph
from ..storage import discard, stash
from .common import Outcome, candidates, lost_bits, need_table


def _min_rounds(arcs: DataFrame, start: DataFrame, add_weight: bool, max_rounds: int) -> Outcome:
    state, active = stash(start, "vm"), None
    active = state.where("value is not null")
    messages, k = 0, 0
    while k < max_rounds:
        k += 1
        send = arcs.join(active.select(F.col("node").alias("src"), "value"), "src")
        value = F.col("value") + F.col("weight") if add_weight else F.col("value")
        got = send.groupBy("dst").agg(F.min(value).alias("m"), F.count(F.lit(1)).alias("n"))
        nxt = state.select("node", "value").join(got.withColumnRenamed("dst", "node"), "node", "left")
        better = F.col("m").isNotNull() & (F.col("value").isNull() | (F.col("m") < F.col("value")))
        nxt = stash(nxt.select("node", F.when(better, F.col("m")).otherwise(F.col("value")).alias("value"), F.coalesce(better, F.lit(False)).alias("hot"), F.coalesce("n", F.lit(0)).alias("n")), "vm")
        row = nxt.agg(F.sum("n"), F.count_if("hot")).first()
        messages += row[0] or 0
        discard(state)
        state = nxt
        active = nxt.where("hot")
        if not row[1]:
            break
    return Outcome(state.select("node", "value"), k, messages)


def sssp(g: Graph, source: int, max_rounds: int = 10_000) -> Outcome:
    start = g.vertices().select(F.col("id").alias("node"), F.when(F.col("id") == source, F.lit(0).cast("long")).alias("value"))
    return _min_rounds(stash(g.arcs(), "arcs"), start, True, max_rounds)


def cc(g: Graph, max_rounds: int = 10_000) -> Outcome:
    start = g.vertices().select(F.col("id").alias("node"), F.col("id").alias("value"))
    return _min_rounds(stash(g.arcs(), "arcs"), start, False, max_rounds)


def sim(g: Graph, pattern, max_rounds: int = 10_000) -> Outcome:
    """Nodes keep a counter per pattern edge; a lost bit is a message to the predecessors."""
    arcs = stash(g.arcs().select("src", "dst").distinct(), "arcs")
    cand = stash(candidates(g, pattern), "cand")  # u, v
    edges = need_table(g, pattern)  # u, w
    own = cand.join(F.broadcast(edges), "u").select("u", F.col("v").alias("src"), "w")
    held = arcs.join(cand.select(F.col("u").alias("w"), F.col("v").alias("dst")), "dst")
    count = own.join(held.groupBy("src", "w").agg(F.count(F.lit(1)).alias("n")), ["src", "w"], "left")
    count = stash(count.select("u", F.col("src").alias("v"), "w", F.coalesce("n", F.lit(0)).alias("n")), "count")
    alive, k, messages = cand, 0, 0
    lost = stash(count.where("n = 0").select("u", "v").distinct(), "lost")
    while k < max_rounds:
        k += 1
        size = lost.count()
        if not size:
            break
        alive = stash(alive.join(lost, ["u", "v"], "left_anti"), "alive")
        send = arcs.join(lost.select(F.col("u").alias("w"), F.col("v").alias("dst")), "dst").groupBy("src", "w").agg(F.count(F.lit(1)).alias("less"))
        count = count.join(send.withColumnRenamed("src", "v"), ["v", "w"], "left").select("u", "v", "w", (F.col("n") - F.coalesce("less", F.lit(0))).alias("n"))
        count = stash(count, "count")
        messages += send.agg(F.coalesce(F.sum("less"), F.lit(0))).first()[0]
        lost = stash(count.where("n <= 0").select("u", "v").distinct().join(alive, ["u", "v"], "left_semi"), "lost")
    return Outcome(lost_bits(alive, pattern), k, messages)


def cf(ratings: DataFrame, k: int = 8, gamma: float = 0.002, lam: float = 0.05, rounds: int = 10) -> Outcome:
    """Users and items alternate: gradient messages along ratings, summed per receiver."""
    from .common import gradient_rounds

    return gradient_rounds(ratings, k, gamma, lam, rounds, alternate=True)
