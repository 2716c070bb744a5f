"""Graph simulation of small patterns."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from ..fragments import Fragment
from ..model import FragmentedGraph
from ..runtime.program import Answer, FragmentProgram, LocalResult
from ..runtime.rounds import RunResult, run


@dataclass(frozen=True)
class Pattern:
    """Query nodes by label, and directed edges between their numbers."""

    labels: tuple[str, ...]
    edges: tuple[tuple[int, int], ...]

    def __post_init__(self):
        if len(self.labels) > 63:
            raise ValueError("a pattern has at most 63 nodes")


@dataclass(frozen=True)
class CodedPatterns:
    codes: tuple[tuple[int, ...], ...]
    edges: tuple[tuple[tuple[int, int], ...], ...]


def bits(query: CodedPatterns) -> type:
    """The smallest number that has a bit for each node of the largest pattern."""
    most = max(map(len, query.codes), default=0)
    return np.uint8 if most <= 8 else np.uint16 if most <= 16 else np.uint32 if most <= 32 else np.int64


class Simulation(FragmentProgram):
    """Slots are bit masks of the pattern nodes that a node still matches; the merge is AND.

    A node loses pattern node u if for some edge (u, w) no successor holds w.
    Only a node's owner judges it; copies start with what their label allows.
    """

    merge, value_type = "and", "long"
    answer_ddl = "q int, u int, v long"

    def _start(self, query: CodedPatterns, frag: Fragment) -> np.ndarray:
        kind = bits(query)
        mask = np.zeros((len(query.codes), len(frag)), kind)
        for q, codes in enumerate(query.codes):
            for u, c in enumerate(codes):
                if c >= 0:
                    mask[q, frag.label == c] |= kind(1 << u)
        return mask

    def _shrink(self, query: CodedPatterns, frag: Fragment, mask: np.ndarray, q: int, todo: np.ndarray) -> tuple[np.ndarray, int]:
        """Judge the owned nodes ``todo`` and, as bits fall, their predecessors; returns who lost bits."""
        fell, touched = [], 0
        row = mask[q]
        kind = row.dtype.type
        need = np.zeros(64, kind)
        for u, w in query.edges[q]:
            need[u] |= kind(1 << w)
        todo = todo[frag.owned[todo] & (row[todo] != 0)]
        while len(todo):
            count = frag.indptr[todo + 1] - frag.indptr[todo]
            touched += int(count.sum())
            at = np.arange(int(count.sum())) - np.repeat(np.cumsum(count) - count, count) + np.repeat(frag.indptr[todo], count)
            have = np.zeros(len(todo), kind)
            full = np.flatnonzero(count)
            if len(full):
                have[full] = np.bitwise_or.reduceat(row[frag.target[at]], (np.cumsum(count) - count)[full])
            new = row[todo].copy()
            for u in range(len(query.codes[q])):
                lost = (need[u] & ~have) != 0
                new[lost] &= ~kind(1 << u)
            gone = todo[new != row[todo]]
            row[todo] = new
            if not len(gone):
                break
            fell.append(gone)
            src, first = frag.back
            n = first[gone + 1] - first[gone]
            todo = np.unique(src[np.arange(int(n.sum())) - np.repeat(np.cumsum(n) - n, n) + np.repeat(first[gone], n)])
            touched += int(n.sum())
            todo = todo[frag.owned[todo] & (row[todo] != 0)]
        return np.unique(np.concatenate(fell)) if fell else np.zeros(0, np.int64), touched

    def _run(self, query, frag: Fragment, mask: np.ndarray, todo: dict[int, np.ndarray]) -> LocalResult:
        qs, vs, touched = [], [], 0
        for q, nodes in todo.items():
            fell, n = self._shrink(query, frag, mask, q, nodes)
            fell = fell[frag.border[fell] & frag.owned[fell]]
            qs.append(np.full(len(fell), q, np.int32))
            vs.append(fell)
            touched += n
        q, v = (np.concatenate(x) if x else np.zeros(0, np.int64) for x in (qs, vs))
        return LocalResult((mask,), q.astype(np.int32), frag.nodes[v], mask[q, v].astype(np.int64) if len(v) else np.zeros(0, np.int64), touched)

    def solve(self, query: CodedPatterns, frag: Fragment) -> LocalResult:
        mask = self._start(query, frag)
        return self._run(query, frag, mask, {q: np.flatnonzero(frag.owned) for q in range(len(query.codes))})

    def absorb(self, query, frag: Fragment, state, q, node, value) -> LocalResult:
        mask = state[0]
        v = frag.find(node)
        todo = {}
        src, first = frag.back
        for p in np.unique(q).tolist():
            own = q == p
            w, new = v[own], mask[p, v[own]] & value[own].astype(mask.dtype)
            w_changed = w[new != mask[p, w]]
            mask[p, w] = new
            n = first[w_changed + 1] - first[w_changed]
            if n.sum():
                todo[p] = np.unique(src[np.arange(int(n.sum())) - np.repeat(np.cumsum(n) - n, n) + np.repeat(first[w_changed], n)])
        return self._run(query, frag, mask, todo)

    def slots(self, query, frag: Fragment, state):
        v = np.flatnonzero(frag.border & frag.owned)
        n = len(state[0])
        return np.repeat(np.arange(n, dtype=np.int32), len(v)), np.tile(frag.nodes[v], n), state[0][:, v].ravel().astype(np.int64)

    def resolve(self, query, frag: Fragment, state, q, node, value) -> LocalResult:
        old, mask = state[0].copy(), self._start(query, frag)
        v = frag.find(node)
        np.bitwise_and.at(old, (q, v), value.astype(old.dtype))
        mask[:, ~frag.owned] &= old[:, ~frag.owned]
        r = self._run(query, frag, mask, {p: np.flatnonzero(frag.owned) for p in range(len(query.codes))})
        at = frag.find(r.node)
        news = mask[r.q, at] != old[r.q, at] if len(at) else np.zeros(0, bool)
        return LocalResult(r.state, r.q[news], r.node[news], r.value[news], r.touched)

    def gather(self, query, frag: Fragment, state) -> Answer:
        own = np.flatnonzero(frag.owned)
        q, u, v = [], [], []
        for p, codes in enumerate(query.codes):
            for k in range(len(codes)):
                hit = own[(state[0][p, own] >> k) & 1 == 1]
                q.append(np.full(len(hit), p, np.int32))
                u.append(np.full(len(hit), k, np.int32))
                v.append(frag.nodes[hit])
        cat = lambda x, t: pa.array(np.concatenate(x).astype(t) if x else np.zeros(0, t))
        return Answer({"q": cat(q, np.int32), "u": cat(u, np.int32), "v": cat(v, np.int64)})


def coded(fg: FragmentedGraph, patterns: list[Pattern]) -> CodedPatterns:
    return CodedPatterns(tuple(tuple(fg.labels.get(x, -1) for x in p.labels) for p in patterns), tuple(p.edges for p in patterns))


def whole_matches(raw: DataFrame, patterns: list[Pattern]) -> DataFrame:
    """Drop the answers of patterns with a node that nothing matches."""
    full = raw.groupBy("q").agg(F.countDistinct("u").alias("n"))
    size = F.element_at(F.array(*[F.lit(len(p.labels)) for p in patterns]), F.col("q") + 1)
    return raw.join(F.broadcast(full.where(F.col("n") == size).select("q")), "q", "left_semi")  # a row for each pattern


def simulate_many(fg: FragmentedGraph, patterns: list[Pattern], **options) -> RunResult:
    """``(q, u, v)`` for all patterns in one run."""
    r = run(fg, Simulation(), coded(fg, patterns), **options)
    r.df = whole_matches(r.df, patterns)
    return r


def simulate(fg: FragmentedGraph, pattern: Pattern, **options) -> RunResult:
    """``(u, v)``: the largest simulation, empty if a pattern node has no match."""
    r = simulate_many(fg, [pattern], **options)
    r.df = r.df.select("u", "v")
    return r


def matches(fg: FragmentedGraph, pattern: Pattern) -> bool:
    return not simulate(fg, pattern).df.isEmpty()


def prune_labels(nodes: DataFrame, edges: DataFrame, patterns: list[Pattern]) -> tuple[DataFrame, DataFrame]:
    """Nodes whose label no pattern asks for match nothing: leave them out before fragmenting."""
    names = sorted({x for p in patterns for x in p.labels})
    keep = nodes.where(F.col("label").isin(names))
    ids = keep.select("id")
    e = edges.join(ids.withColumnRenamed("id", "src"), "src", "left_semi").join(ids.withColumnRenamed("id", "dst"), "dst", "left_semi")
    return keep, e
