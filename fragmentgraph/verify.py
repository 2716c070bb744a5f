"""Audits of runs: fixpoints, monotone slots, independence of the partitioner."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window, functions as F

from . import fragments
from .model import FragmentedGraph, Graph
from .runtime.mailbox import route
from .runtime.program import FragmentProgram
from .runtime.rounds import RunResult, run


def monotone(history: DataFrame, order: str) -> DataFrame:
    """Reported values that do not move in the order ("down", "up", "bits") from one round to the next."""
    slot = history.groupBy("q", "node", "round").agg((F.min if order == "down" else F.max if order == "up" else F.bit_and)("value").alias("value"))
    w = Window.partitionBy("q", "node").orderBy("round")
    before = slot.withColumn("old", F.lag("value").over(w)).where("old is not null")
    bad = {"down": F.col("value") >= F.col("old"), "up": F.col("value") <= F.col("old"), "bits": (F.col("value").bitwiseAND(F.col("old")) != F.col("value")) | (F.col("value") == F.col("old"))}[order]
    return before.where(bad)


def strict_monotone(r: RunResult, order: str) -> None:
    if not monotone(r.history(), order).isEmpty():
        raise AssertionError("a slot moved against its order")


def is_fixpoint(fg: FragmentedGraph, program: FragmentProgram, query, r: RunResult, key: list[str]) -> DataFrame:
    """Deliver every border value once more from the final state; rows of the answer that change."""
    mail = route(r.history().groupBy("q", "node").agg(*_final(program.merge)).join(fg.holders.select("node", "fid"), "node").select("fid", "q", "node", "value"), fg.holders, program.merge, False).distinct()
    again = run(fg, program, query, start=(r.state, mail))
    return r.df.select(*key).exceptAll(again.df.select(*key))


def _final(merge: str):
    from .runtime.merge import merged

    return [merged(merge)]


def partition_invariance(g: Graph, owners: list[tuple[DataFrame, int]], solve, key: list[str]) -> int:
    """Rows in which the answers under different owners differ."""
    first, off = None, 0
    for own, m in owners:
        df = solve(fragments.build(g, own, m)).select(*key)
        if first is None:
            first = df
        else:
            off += first.exceptAll(df).count() + df.exceptAll(first).count()
    return off


def same(a: DataFrame, b: DataFrame) -> bool:
    return a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()
