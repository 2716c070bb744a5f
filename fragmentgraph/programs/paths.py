"""Shortest paths from one or several sources."""

from __future__ import annotations

import heapq
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from ..fragments import Fragment
from ..model import FragmentedGraph
from ..runtime.program import Answer, FragmentProgram, LocalResult
from ..runtime.rounds import RunResult, run

FAR = 1 << 62
#: Places of one distance that are expanded one by one at most; arcs that are expanded at once.
FEW, ARCS = 16, 1 << 20


@dataclass(frozen=True)
class PathQuery:
    sources: tuple[int, ...]
    unit: bool = False
    max_dist: int | None = None
    target: int | None = None


class ShortestPaths(FragmentProgram):
    """Slots are distances; the least wins.  State: distances (source x node)."""

    merge, value_type = "min", "long"
    answer_ddl = "q int, node long, dist long"

    def _relax(self, query: PathQuery, frag: Fragment, dist: np.ndarray, seeds: np.ndarray) -> tuple[np.ndarray, int]:
        """Best-first search from the places ``seeds`` of the flat ``dist``; returns marks of the places that fell and the work done.

        Places of one distance are expanded at once where there are many.
        """
        n, flat, touched = len(frag), dist.reshape(-1), 0
        fell = np.zeros(len(flat), bool)
        indptr, target, limit = frag.indptr, frag.target, query.max_dist if query.max_dist is not None else FAR
        weight = frag.memo.setdefault("ones", np.ones(len(target), np.int64)) if query.unit else frag.cost
        end = int(frag.find(np.int64(query.target))) if query.target is not None else n
        held = end < n and frag.nodes[end] == query.target
        # Single places, and groups of places by distance.
        heap, groups, distances = [], {}, []

        def put(at: np.ndarray, value: np.ndarray) -> None:
            if len(at) > FEW:
                order = np.argsort(value, kind="stable")
                at, value = at[order], value[order]
                cuts = np.flatnonzero(np.diff(value)) + 1
                if len(cuts) * FEW < len(at):
                    for part, d in zip(np.split(at, cuts), value[np.concatenate(([0], cuts))].tolist(), strict=True):
                        if d not in groups:
                            heapq.heappush(distances, d)
                        groups.setdefault(d, []).append(part)
                    return
            for d, i in zip(value.tolist(), at.tolist(), strict=True):
                heapq.heappush(heap, (d, i))

        put(seeds, flat[seeds])
        while heap or distances:
            d = min(heap[0][0] if heap else FAR, distances[0] if distances else FAR)
            group = []
            while heap and heap[0][0] == d:
                group.append(heapq.heappop(heap)[1])
            if distances and distances[0] == d:
                heapq.heappop(distances)
                group = np.unique(np.concatenate((np.array(group, np.int64), *groups.pop(d))))
            if len(group) > FEW:
                group = np.asarray(group)
                group = group[flat[group] == d]
                if held:
                    group = group[d <= flat[group // n * n + end]]
                fell[group] = True
                first = indptr[group % n]
                count = indptr[group % n + 1] - first
                done = np.cumsum(count)
                touched += int(count.sum())
                lo = 0
                while lo < len(group):
                    # Some arcs at a time.
                    hi = max(lo + 1, int(np.searchsorted(done, (done[lo - 1] if lo else 0) + ARCS, "right")))
                    k = count[lo:hi]
                    arc = np.arange(int(k.sum())) + np.repeat(first[lo:hi] - (np.cumsum(k) - k), k)
                    to, nd = np.repeat(group[lo:hi] // n * n, k) + target[arc], d + weight[arc]
                    better = (nd < flat[to]) & (nd <= limit)
                    to, nd = to[better], nd[better]
                    np.minimum.at(flat, to, nd)
                    best = nd == flat[to]
                    put(to[best], nd[best])
                    lo = hi
                continue
            for i in group:
                q, v = divmod(int(i), n)
                row = dist[q]
                # Beyond a known way to the target nothing can shorten it.
                if d > row[v] or (held and d > row[end]):
                    continue
                fell[i] = True
                a, z = indptr[v], indptr[v + 1]
                touched += int(z - a)
                if z > a:
                    to, nd = target[a:z], d + weight[a:z]
                    better = (nd < row[to]) & (nd <= limit)
                    for t, x in zip(to[better].tolist(), nd[better].tolist(), strict=True):
                        if x < row[t]:
                            row[t] = x
                            heapq.heappush(heap, (x, q * n + t))
        return fell, touched

    def _report(self, frag: Fragment, dist, fell: np.ndarray, touched: int) -> LocalResult:
        q, v = np.nonzero(fell.reshape(dist.shape) & frag.border)
        return LocalResult((dist,), q.astype(np.int32), frag.nodes[v], dist[q, v], touched)

    def _starts(self, query: PathQuery, frag: Fragment) -> list[tuple[int, int]]:
        """The sources that the fragment holds: their number and place."""
        at = [int(frag.find(np.int64(s))) for s in query.sources]
        return [(q, v) for q, (s, v) in enumerate(zip(query.sources, at, strict=True)) if v < len(frag) and frag.nodes[v] == s]

    def solve(self, query: PathQuery, frag: Fragment) -> LocalResult:
        dist = np.full((len(query.sources), len(frag)), FAR, np.int64)
        seeds = [(q, v) for q, v in self._starts(query, frag) if frag.owned[v]]
        for q, v in seeds:
            dist[q, v] = 0
        return self._report(frag, dist, *self._relax(query, frag, dist, np.array([q * len(frag) + v for q, v in seeds], np.int64)))

    def absorb(self, query: PathQuery, frag: Fragment, state, q, node, value) -> LocalResult:
        dist = state[0]
        flat, at = dist.reshape(-1), q * np.int64(len(frag)) + frag.find(node)
        news = value < flat[at]
        at, value = at[news], value[news]
        np.minimum.at(flat, at, value)
        at = np.unique(at)
        came = flat[at]
        fell, touched = self._relax(query, frag, dist, at)
        # What came by mail is known where it came from.
        fell[at[flat[at] == came]] = False
        return self._report(frag, dist, fell, touched)

    def slots(self, query: PathQuery, frag: Fragment, state):
        q, v = np.nonzero((state[0] < FAR) & frag.border)
        return q.astype(np.int32), frag.nodes[v], state[0][q, v]

    def resolve(self, query: PathQuery, frag: Fragment, state, q, node, value) -> LocalResult:
        # From the border's distances, the sources and the mail; the inner ones are found again.
        known = np.where(frag.border, state[0], FAR)
        for a, v in self._starts(query, frag):
            known[a, v] = 0
        np.minimum.at(known, (q, frag.find(node)), value)
        dist = known.copy()
        fell, touched = self._relax(query, frag, dist, np.flatnonzero(known < FAR))
        return self._report(frag, dist, fell & (dist < known).reshape(-1), touched)

    def gather(self, query: PathQuery, frag: Fragment, state) -> Answer:
        dist = state[0]
        own = np.flatnonzero(frag.owned)
        n = len(query.sources)
        d = dist[:, own].ravel()
        return Answer({
            "q": pa.array(np.repeat(np.arange(n, dtype=np.int32), len(own))), "node": pa.array(np.tile(frag.nodes[own], n)),
            "dist": pa.array(d, mask=d >= FAR),
        })


def shortest_paths(fg: FragmentedGraph, source: int | None = None, sources: list[int] | None = None, unit: bool = False, max_dist: int | None = None, target: int | None = None, **options) -> RunResult:
    """``(q, node, dist)`` for all nodes; unreachable nodes have null distances.

    With a ``target`` only its distance, and those on shortest paths to it, are final.
    """
    query = PathQuery(tuple(sources if sources is not None else [source]), unit, max_dist, target)
    return run(fg, ShortestPaths(), query, **options)


def path_tree(fg: FragmentedGraph, dist: DataFrame) -> DataFrame:
    """``src, dst``: for each reached node the smallest predecessor on a tight edge of ``dist(node, dist)``."""
    d = dist.where("dist is not null").select("node", "dist")
    tight = fg.graph.arcs().join(d.toDF("src", "a"), "src").join(d.toDF("dst", "b"), "dst").where("a + weight = b")
    return tight.groupBy("dst").agg(F.min("src").alias("src")).select("src", "dst")


def point_to_point(fg: FragmentedGraph, source: int, target: int, **options) -> DataFrame:
    """``node, dist, step`` along one shortest path, from the target back to the source.

    The tree is climbed by doubling: a node's jump of 2 ** k steps is two jumps
    of half the length, so a path of n steps takes log n jobs.
    """
    from ..storage import stash

    dist = stash(shortest_paths(fg, source, target=target, **options).df.select("node", "dist"), "dist")
    jump = stash(path_tree(fg, dist).where(F.col("dst") != source).select(F.col("dst").alias("at"), F.col("src").alias("to")), "tree")
    path = dist.where((F.col("node") == target) & F.col("dist").isNotNull()).select("node", F.lit(0).alias("step"))
    span = 1
    while True:
        # All nodes of the path known so far jump by as many steps as there are.
        more = path.join(jump, F.col("node") == F.col("at")).select(F.col("to").alias("node"), (F.col("step") + span).alias("step"))
        path = stash(path.union(more), "path")
        if path.where(F.col("node") == source).limit(1).count() or not path.where(F.col("step") >= span).limit(1).count():
            break
        jump = stash(jump.join(jump.toDF("to", "far"), "to").select("at", F.col("far").alias("to")), "jumps")
        span *= 2
    return path.join(dist, "node").select("node", "dist", "step")
