"""Collaborative filtering by stochastic gradient descent on shared vectors."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from ..fragments import Fragment
from ..model import FragmentedGraph
from ..nearest import nearest
from ..runtime.program import Answer, FragmentProgram, LocalResult
from ..runtime.rounds import RunResult, run
from ..storage import stash

#: Mini-batches whose ratings are fetched at a time.
BATCHES = 4096


@dataclass(frozen=True)
class FactorQuery:
    k: int = 8
    gamma: float = 0.03
    lam: float = 0.05
    batch: int = 64
    epochs: int = 2
    max_rounds: int = 8
    tol: float = 0.0
    seed: int = 3


def initial(nodes: np.ndarray, k: int) -> np.ndarray:
    """A start vector for each id: integer mixing scaled to [-0.5, 0.5]; every fragment finds the same."""
    x = (nodes.astype(np.uint64)[:, None] * np.uint64(0x9E3779B97F4A7C15)) ^ (np.arange(1, k + 1, dtype=np.uint64) * np.uint64(0xBF58476D1CE4E5B9))[None, :]
    x ^= x >> np.uint64(29)
    x *= np.uint64(0x94D049BB133111EB)
    return ((x >> np.uint64(40)).astype(np.float64) / (1 << 24) - 0.5)


def _twice(at: np.ndarray, size: int, beyond: int) -> np.ndarray:
    """For each ``size`` entries, whether one is there twice; entries are below ``beyond``."""
    k = -(-len(at) // size)
    rows = np.concatenate((at, np.arange(beyond, beyond + k * size - len(at)))).reshape(k, size)
    rows.sort(axis=1)
    return (rows[:, 1:] == rows[:, :-1]).any(axis=1)


class Factorize(FragmentProgram):
    """Slots are vectors with a time; the latest wins, then the lowest fragment.

    Users and their ratings are owned; item vectors are shared.  A round is
    some passes over the fragment's ratings in mini-batches.
    """

    merge, value_type = "latest", "struct<t:bigint,o:bigint,f:array<double>>"
    answer_ddl = "node long, f array<double>, t long"

    def _train(self, query: FactorQuery, frag: Fragment, f: np.ndarray, t: np.ndarray, edges: np.ndarray, now: int) -> LocalResult:
        rng = np.random.Generator(np.random.PCG64([query.seed, frag.fid, now]))
        source, target, size, n = frag.tail, frag.target, query.batch, len(edges)
        error = 0.0
        whole = f.view(f"V{f.itemsize * f.shape[1]}").ravel()  # vectors as units, which are stored faster
        for _ in range(query.epochs):
            order = rng.permutation(edges)
            error = 0.0
            for first in range(0, n, BATCHES * size):
                some = order[first : first + BATCHES * size]
                u, p, r = source[some], target[some], frag.weight[some]
                free = {k: ~(_twice(u, k * size, len(f)) | _twice(p, k * size, len(f))) for k in (8, 4, 2, 1)}
                miss, i, batches = np.empty(len(some)), 0, -(-len(some) // size)
                while i < batches:
                    # Batches that share no vector among them are one step.
                    k = next((k for k in (8, 4, 2) if i % k == 0 and free[k][i // k]), 1)
                    lo, hi = i * size, min((i + k) * size, len(some))
                    at = np.concatenate((u[lo:hi], p[lo:hi]))
                    old = f.take(at, 0)
                    fu, fp = old[: hi - lo], old[hi - lo :]
                    m = np.subtract(r[lo:hi], np.vecdot(fu, fp), out=miss[lo:hi])
                    # Both steps start from the old vectors.
                    step = (query.gamma * m)[:, None]
                    new = old * (1 - query.gamma * query.lam)
                    new[: hi - lo] += step * fp
                    new[hi - lo :] += step * fu
                    if k > 1 or free[1][i]:
                        whole[at] = new.view(whole.dtype).ravel()
                    else:
                        np.add.at(f, at, new - old)
                    i += k
                error += float(miss @ miss)
        seen = np.zeros(len(frag), bool)
        seen[source[edges]] = True
        seen[target[edges]] = True
        t[seen] = now
        send = now < query.max_rounds and error > query.tol * max(1, n)
        out = np.flatnonzero(seen & frag.border) if send else np.zeros(0, np.int64)
        vectors = pa.ListArray.from_arrays(np.arange(len(out) + 1, dtype=np.int32) * f.shape[1], pa.array(f[out].ravel()))
        value = pa.StructArray.from_arrays([pa.array(np.full(len(out), now)), pa.array(np.full(len(out), -frag.fid)), vectors], ["t", "o", "f"])
        return LocalResult((f, t, error), np.zeros(len(out), np.int32), frag.nodes[out], value, n * query.epochs)

    def _take(self, frag: Fragment, state, node: np.ndarray, value: pa.StructArray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """State with the vectors that came and are not older, and the places of all that came."""
        f, t = state[0].copy(), state[1].copy()
        v = frag.find(node)
        time, vector = value.field("t").to_numpy(zero_copy_only=False), value.field("f")
        new = (time >= t[v]) & vector.is_valid().to_numpy(zero_copy_only=False)
        at = v[new]
        f[at] = vector.filter(pa.array(new)).flatten().to_numpy(zero_copy_only=False).reshape(len(at), f.shape[1])
        t[at] = time[new]
        return f, t, v

    def solve(self, query: FactorQuery, frag: Fragment) -> LocalResult:
        return self._train(query, frag, initial(frag.nodes, query.k), np.zeros(len(frag), np.int64), np.arange(len(frag.target)), 1)

    def absorb(self, query: FactorQuery, frag: Fragment, state, q, node, value) -> LocalResult:
        f, t, v = self._take(frag, state, node, value)
        # Only ratings of updated vectors give new observations.
        changed = np.zeros(len(frag), bool)
        changed[v] = True
        edges = np.flatnonzero(changed[frag.target] | changed[frag.tail])
        return self._train(query, frag, f, t, edges, int(t.max(initial=0)) + 1)

    def resolve(self, query: FactorQuery, frag: Fragment, state, q, node, value) -> LocalResult:
        f, t, _ = self._take(frag, state, node, value)
        return self._train(query, frag, f, t, np.arange(len(frag.target)), int(t.max(initial=0)) + 1)

    def gather(self, query, frag: Fragment, state) -> Answer:
        own = np.flatnonzero(frag.owned)
        return Answer({"node": pa.array(frag.nodes[own]), "f": pa.ListArray.from_arrays(np.arange(len(own) + 1, dtype=np.int32) * state[0].shape[1], pa.array(state[0][own].ravel())), "t": pa.array(state[1][own])})


def factorize(fg: FragmentedGraph, query: FactorQuery | None = None, **options) -> RunResult:
    """``(node, f, t)`` for all nodes of a bipartite rating graph (edges user -> item, weight = rating)."""
    query = query or FactorQuery()
    r = run(fg, Factorize(), query, max_rounds=query.max_rounds, **({"history": False} | options))
    # Written once: Spark takes a table that Python makes of a few files for a small one, and would broadcast it.
    r.df = stash(r.df, "factors")
    return r


def dot(a: str, b: str):
    return F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)


def predictions(ratings: DataFrame, factors: DataFrame) -> DataFrame:
    """``src, dst, rating, guess``."""
    fu, fp = factors.select(F.col("node").alias("src"), F.col("f").alias("fu")), factors.select(F.col("node").alias("dst"), F.col("f").alias("fp"))
    return ratings.join(fu, "src").join(fp, "dst").withColumn("guess", dot("fu", "fp"))


def objective(ratings: DataFrame, factors: DataFrame, lam: float) -> DataFrame:
    """Squared errors of known ratings plus the weighted norms of their vectors."""
    p = predictions(ratings.where("rating is not null"), factors)
    return p.agg(F.sum(F.pow(F.col("rating") - F.col("guess"), 2) + lam * (dot("fu", "fu") + dot("fp", "fp"))).alias("objective"), F.count(F.lit(1)).alias("n"))


def rmse(ratings: DataFrame, factors: DataFrame) -> DataFrame:
    p = predictions(ratings, factors)
    return p.agg(F.sqrt(F.avg(F.pow(F.col("rating") - F.col("guess"), 2))).alias("rmse"), F.avg(F.abs(F.col("rating") - F.col("guess"))).alias("mae"), F.count(F.lit(1)).alias("n"))


def recommend(factors: DataFrame, users: DataFrame, items: DataFrame, n: int = 5) -> DataFrame:
    """``user, item, score``: the best items of each user, ties by id."""
    some = lambda ids: factors.join(ids, "node", "left_semi").select(F.col("node").alias("id"), F.col("f").alias("x"))
    return nearest(some(users), some(items), n).toDF("user", "item", "score")
