"""Other parallel models run by rounds: map/reduce chains, vertex programs, PRAM steps."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, functions as F

from .fragments import Fragment
from .model import FragmentedGraph
from .runtime.program import Answer, FragmentProgram, LocalResult
from .runtime.rounds import RunResult, run
from .storage import stash


def mapreduce(rows: DataFrame, stages: list[tuple[Callable[[DataFrame], DataFrame], Callable[[Column], Column]]]) -> tuple[DataFrame, int]:
    """Chains of (map, reduce): map gives ``key, value`` rows, reduce is an aggregate of ``value``.

    Each pair is one round: pairs are mail to the fragment that the key hashes to.
    """
    rounds = 0
    for mapper, reducer in stages:
        rows = stash(mapper(rows).groupBy("key").agg(reducer(F.col("value")).alias("value")), "mapreduce")
        rounds += 1
    return rows, rounds


class VertexProgram(FragmentProgram):
    """An unmodified vertex function inside fragments: one hop of messages a round, as in a vertex-centric engine.

    ``init(ids) -> value`` and ``send(value, weight) -> message`` are vectorised;
    messages to a vertex are combined by ``combine`` ("min" or "max"), and a
    vertex is active in a round if its value moved in the one before.
    """

    value_type = "long"
    answer_ddl = "node long, value long"

    def __init__(self, init: Callable, send: Callable, combine: str = "min"):
        self.init, self.send, self.merge = init, send, combine
        self.at = {"min": np.minimum.at, "max": np.maximum.at}[combine]

    def _better(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        return a < b if self.merge == "min" else a > b

    def _hop(self, frag: Fragment, value: np.ndarray, active: np.ndarray) -> LocalResult:
        """The active owned vertices send; who hears better is active next."""
        count = frag.indptr[active + 1] - frag.indptr[active]
        e = np.arange(int(count.sum())) - np.repeat(np.cumsum(count) - count, count) + np.repeat(frag.indptr[active], count)
        message = self.send(np.repeat(value[active], count), frag.cost[e])
        new = value.copy()
        self.at(new, frag.target[e], message)
        got = np.flatnonzero(self._better(new, value))
        out, later = got[frag.border[got]], got[frag.owned[got]]
        return LocalResult((new, later), np.zeros(len(out), np.int32), frag.nodes[out], new[out], len(e), len(later) > 0)

    def solve(self, query, frag: Fragment) -> LocalResult:
        value = self.init(frag.nodes)
        return self._hop(frag, value, np.flatnonzero((np.abs(value) < 1 << 62) & frag.owned))

    def absorb(self, query, frag: Fragment, state, q, node, value) -> LocalResult:
        own, active = state
        v = frag.find(node)
        better = self._better(value, own[v])
        self.at(own, v, value)
        return self._hop(frag, own, np.union1d(active, v[better & frag.owned[v]]))

    def gather(self, query, frag: Fragment, state) -> Answer:
        own = np.flatnonzero(frag.owned)
        return Answer({"node": pa.array(frag.nodes[own]), "value": pa.array(state[0][own])})


def vertex_program(fg: FragmentedGraph, init: Callable, send: Callable, combine: str = "min") -> RunResult:
    return run(fg, VertexProgram(init, send, combine), None)


def pram(memory: DataFrame, steps: int, read: Callable[[int], Column], write: Callable[[int], Column], merge: str = "max", target: Callable[[int], Column] | None = None) -> tuple[DataFrame, int]:
    """Synchronous steps on ``memory(cell, value)``, one processor a cell.

    In step s processor p reads cell ``read(s)`` (null: none) and writes
    ``write(s)`` of ``value`` and ``other`` to cell ``target(s)``, its own if not
    given.  A step is two rounds of mail: requests to the cells that are read,
    then replies with the writes.  Concurrent writes to a cell are merged; cells
    that nobody writes keep their value.
    """
    rounds = 0
    agg = {"max": F.max, "min": F.min, "sum": F.sum}[merge]
    for s in range(steps):
        ask = memory.withColumn("at", read(s))
        reply = ask.join(memory.select(F.col("cell").alias("at"), F.col("value").alias("other")), "at", "left")
        wrote = reply.select((target(s) if target else F.col("cell")).alias("cell"), write(s).alias("new")).groupBy("cell").agg(agg("new").alias("new"))
        memory = stash(memory.join(wrote, "cell", "left").select("cell", F.coalesce("new", "value").alias("value")), "pram")
        rounds += 2
    return memory, rounds


def prefix_sums(memory: DataFrame, n: int) -> tuple[DataFrame, int]:
    """Prefix sums of cells 0..n-1 in log n steps of pointer doubling."""
    steps = max(1, (n - 1).bit_length())
    return pram(memory, steps, lambda s: F.when(F.col("cell") >= 1 << s, F.col("cell") - (1 << s)), lambda s: F.col("value") + F.coalesce("other", F.lit(0)))


def tree_max(memory: DataFrame, n: int) -> tuple[DataFrame, int]:
    """The maximum in cell 0 after log n halvings."""
    steps = max(1, (n - 1).bit_length())
    return pram(memory, steps, lambda s: F.when(F.col("cell") % (1 << (s + 1)) == 0, F.col("cell") + (1 << s)), lambda s: F.greatest("value", "other"))


__all__ = ["mapreduce", "vertex_program", "pram", "prefix_sums", "tree_max"]
