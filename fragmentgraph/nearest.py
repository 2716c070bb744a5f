"""The best partners of each vector by inner product, exactly, block against block in matrix products.

Near vectors of a block form groups.  A bound on a group's products, from its
box and its ball, tells which queries need none of it.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.parquet as pq
from pyspark.sql import DataFrame, functions as F

from .storage import discard, file_system, stash

#: Vectors of a block of queries at least, queries that are compared with a block at a time, vectors of a group, and groups that are compared at a time.
ROWS, ROUND, GROUP, WIDE = 4096, 256, 64, 64
#: Bytes of the vectors of a block at most.
BYTES = 16 << 20
#: A bound is raised by this share of the longest product, so that rounding excludes nothing.
SLACK = 1e-9


def _order(x: np.ndarray) -> np.ndarray:
    """An order in which near vectors share a group: halves by the axis of the widest spread."""
    out, todo = np.arange(len(x)), [(0, len(x))]
    while todo:
        lo, hi = todo.pop()
        if hi - lo > GROUP:
            part = out[lo:hi]
            v = x[part]
            mid = GROUP * (-(-len(part) // GROUP) // 2)
            out[lo:hi] = part[np.argpartition(v[:, v.var(0).argmax()], mid)]
            todo += [(lo, lo + mid), (lo + mid, hi)]
    return out


class _Groups:
    """Bounds on the inner products of unit vectors with each group of a block."""

    def __init__(self, y: np.ndarray):
        first = np.arange(0, len(y), GROUP)
        count = np.diff([*first, len(y)])
        self.low, self.high = np.minimum.reduceat(y, first, axis=0), np.maximum.reduceat(y, first, axis=0)
        self.centre = np.add.reduceat(y, first, axis=0) / count[:, None]
        away = y - np.repeat(self.centre, count, axis=0)
        self.radius = np.sqrt(np.maximum.reduceat(np.vecdot(away, away), first))
        self.slack = SLACK * np.sqrt(np.maximum.reduceat(np.vecdot(y, y), first))

    def bounds(self, u: np.ndarray) -> np.ndarray:
        ball = u @ self.centre.T
        ball += self.radius
        box = np.maximum(u, 0) @ self.high.T
        box += np.minimum(u, 0) @ self.low.T
        np.minimum(ball, box, out=box)
        box += self.slack
        return box


def _pack(table: pa.Table, unit: bool = False) -> pa.Table:
    x = table["x"].combine_chunks()
    flat = x.flatten().to_numpy(zero_copy_only=False).astype(np.float64)
    if unit:
        rows = flat.reshape(len(table), -1)
        norm = np.linalg.norm(rows, axis=1, keepdims=True)
        flat = rows / np.where(norm > 0, norm, 1.0)
    rows = flat.reshape(len(table), -1)
    order = _order(rows)
    return pa.table({"b": table["b"][:1], "ids": pa.array([table["id"].to_numpy()[order].tobytes()], pa.binary()), "xs": pa.array([rows[order].tobytes()], pa.binary())})


def _packed(vectors: DataFrame, unit: bool, tasks: int = 1) -> tuple[DataFrame, int]:
    """A row for each block of vectors, stashed, and the number of blocks: for so many tasks, but of ``ROWS`` vectors at least and ``BYTES`` at most."""
    vectors = stash(vectors.select("id", "x").where("id is not null and x is not null"), "vectors")
    n, width = vectors.agg(F.count(F.lit(1)), F.max(F.size("x"))).first()
    k = max(1, -(-n // max(ROWS, min(-(-n // tasks), BYTES // (8 * max(1, width or 1))))))
    block = F.pmod(F.xxhash64("id"), F.lit(k)).cast("int").alias("b")
    out = stash(vectors.select(block, "id", "x").groupBy("b").applyInArrow(lambda t: _pack(t, unit), "b int, ids binary, xs binary"), "blocks", "zstd")  # pyarrow cannot read all of Spark's lz4 files
    discard(vectors)
    return out, k


def _arrays(b: pa.RecordBatch, i: int) -> tuple[np.ndarray, np.ndarray]:
    ids = np.frombuffer(b.column("ids")[i].as_buffer(), np.int64)
    return ids, np.frombuffer(b.column("xs")[i].as_buffer(), np.float64).reshape(len(ids), -1)


def _better(s: np.ndarray, floor: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """``row, column, score`` of all that may be among a row's ``n`` best and are not below ``floor``; columns come in whole groups."""
    groups = s.reshape(len(s), -1, GROUP)
    top = groups.max(2)
    if top.shape[1] >= n:
        # The n best groups hold n scores of at least this.
        floor = np.maximum(floor, np.partition(top, -n, axis=1)[:, -n])
    row, group = np.nonzero(top >= floor[:, None])
    own = groups[row, group]
    i, j = np.nonzero((own >= floor[row, None]) & (own > -np.inf))
    return row[i], group[i] * GROUP + j, own[i, j]


def nearest(left: DataFrame, right: DataFrame, n: int, others: bool = False, unit: bool = False) -> DataFrame:
    """``src, dst, score``: for each vector of ``left(id, x)`` its ``n`` best of ``right(id, x)``, ties by id, stashed.

    A task takes a block of ``left`` through all blocks of ``right``, which it
    reads from their files; queries that lie together are compared with the
    groups that may hold one of their best, the most promising first.  With
    ``others`` a vector is no partner of its own id; with ``unit`` vectors are
    compared by cosine.
    """
    (queries, k), (blocks, _) = _packed(left, unit, 4 * left.sparkSession.sparkContext.defaultParallelism), _packed(right, unit)
    folder = blocks._stash_path

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        fs, path = file_system(folder)
        files = sorted(f.path for f in fs.get_file_info(pa.fs.FileSelector(path)) if f.path.endswith(".parquet"))
        space, within = np.empty(ROUND * WIDE * GROUP), np.arange(GROUP)  # fresh memory for each comparison would cost more than the products
        for b in batches:
            for i in range(len(b)):
                ids, x = _arrays(b, i)
                length = np.linalg.norm(x, axis=1)
                length[length == 0] = 1.0
                best = [(np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0)) for _ in range(0, len(ids), ROUND)]
                floor = np.full(len(ids), -np.inf)
                for file in files:
                    with fs.open_input_file(file) as f:
                        for part in pq.ParquetFile(f).iter_batches(batch_size=1):
                            to, y = _arrays(part, 0)
                            groups = _Groups(y)
                            for turn, lo in enumerate(range(0, len(ids), ROUND)):
                                own, q, size = ids[lo : lo + ROUND], x[lo : lo + ROUND], length[lo : lo + ROUND]
                                bound = groups.bounds(q / size[:, None])
                                top = bound.max(0)
                                promising = np.argsort(-top)
                                for at in range(0, len(promising), WIDE):
                                    some, least = promising[at : at + WIDE], floor[lo : lo + ROUND] / size
                                    if top[some[0]] < least.min():
                                        break
                                    some = some[(bound[:, some] >= least[:, None]).any(0)]
                                    if not len(some):
                                        continue
                                    place = (some[:, None] * GROUP + within).ravel()
                                    beyond = place >= len(to)
                                    place[beyond] = 0
                                    there = to[place]
                                    s = space[: len(own) * len(place)].reshape(len(own), len(place))
                                    np.matmul(q, y[place].T, out=s)
                                    s[:, beyond] = -np.inf
                                    if others:
                                        for r in np.flatnonzero(np.isin(own, there)):
                                            s[r, there == own[r]] = -np.inf
                                    r, c, score = _better(s, floor[lo : lo + ROUND], n)
                                    r, c, score = (np.concatenate(z) for z in zip(best[turn], (r, there[c], score), strict=True))
                                    order = np.lexsort((c, -score, r))
                                    r, c, score = r[order], c[order], score[order]
                                    rank = np.arange(len(r)) - np.searchsorted(r, r)
                                    last = np.flatnonzero(rank == n - 1)
                                    floor[lo + r[last]] = score[last]
                                    keep = rank < n
                                    best[turn] = r[keep], c[keep], score[keep]
                for turn, (r, c, score) in enumerate(best):
                    yield pa.record_batch([pa.array(ids[turn * ROUND + r]), pa.array(c), pa.array(score)], names=["src", "dst", "score"])

    out = stash(queries.repartitionById(k, F.col("b")).mapInArrow(run, "src long, dst long, score double"), "nearest")
    discard(queries, blocks)
    return out
