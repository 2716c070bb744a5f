"""Gradient sums that nodes gather along their ratings, block by block: a round moves vectors, no ratings."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from ..storage import appearing, discard, file_system, new_path, remove, stash
from .common import Outcome, start_vector

#: Ratings that the nodes of a block read, about; a rating is read by both its ends.
READS = 4_000_000
#: Ratings whose gradients are found at a time.
CHUNK = 1 << 16


def _read(uri: str, kind: type) -> np.ndarray:
    """The numbers of a file, mapped where it is local."""
    fs, path = file_system(uri)
    if not fs.get_file_info(path).size:
        return np.zeros(0, kind)
    with pa.memory_map(path) if fs.type_name == "local" else fs.open_input_file(path) as f:
        return np.frombuffer(f.read_buffer(), kind)


def _write(uri: str, x: np.ndarray) -> None:
    with appearing(uri) as out:
        out.write(np.ascontiguousarray(x).tobytes())


def _begin(folder: str):
    """Write the ids of a block's nodes in order, and their vectors."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, list] = {}
        for x in batches:
            block, node = x.column("b").to_numpy(), x.column("node").to_numpy()
            f = x.column("f").flatten().to_numpy().reshape(len(x), -1)
            for b in np.unique(block).tolist():
                held.setdefault(b, []).append((node[block == b], f[block == b]))
        for b, parts in held.items():
            node, f = (np.concatenate(p) for p in zip(*parts, strict=True))
            order = np.argsort(node)
            _write(f"{folder}/ids/{b}", node[order])
            _write(f"{folder}/0/{b}", f[order])
            yield pa.record_batch([pa.array([b], pa.int32())], names=["b"])

    return run


def _deal(folder: str, blocks: list[int]):
    """Write a block's ratings by the block of the other end and by node, with places instead of ids."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, list] = {}
        for x in batches:
            block, c, node, other, rating = (x.column(n).to_numpy() for n in ("b", "c", "node", "other", "rating"))
            for b in np.unique(block).tolist():
                at = block == b
                held.setdefault(b, []).append((c[at].astype(np.int32), node[at], other[at], rating[at]))
        for b in list(held):
            c, node, other, rating = (np.concatenate(p) for p in zip(*held.pop(b), strict=True))
            own = np.searchsorted(_read(f"{folder}/ids/{b}", np.int64), node).astype(np.int32)
            order = np.lexsort((other, own, c))
            c, own, other, rating = c[order], own[order], other[order], rating[order]
            place, first = np.empty(len(c), np.int32), np.searchsorted(c, [*blocks, blocks[-1] + 1])
            for d, lo, hi in zip(blocks, first, first[1:], strict=False):
                place[lo:hi] = np.searchsorted(_read(f"{folder}/ids/{d}", np.int64), other[lo:hi])
            for name, values in (("first", first.astype(np.int64)), ("own", own), ("other", place), ("rating", rating)):
                _write(f"{folder}/{name}/{b}", values)
            yield pa.record_batch([pa.array([b], pa.int32())], names=["b"])

    return run


def _round(folder: str, blocks: list[int], k: int, gamma: float, lam: float, turn: int):
    """Every node gathers the gradients of all its ratings from the vectors of the last round, then takes its step."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for x in batches:
            for b in x.column("b").to_pylist():
                f = _read(f"{folder}/{turn}/{b}", np.float64).reshape(-1, k)
                first, own, other, rating = (_read(f"{folder}/{n}/{b}", t) for n, t in (("first", np.int64), ("own", np.int32), ("other", np.int32), ("rating", np.float64)))
                sums = np.zeros_like(f)
                for d, begin, end in zip(blocks, first, first[1:], strict=False):
                    there = _read(f"{folder}/{turn}/{d}", np.float64).reshape(-1, k)
                    for lo in range(begin, end, CHUNK):
                        hi = min(end, lo + CHUNK)
                        i = own[lo:hi]
                        fi, fj = f.take(i, 0), there.take(other[lo:hi], 0)
                        e = rating[lo:hi] - np.vecdot(fi, fj)
                        # A node's ratings lie together.
                        at = np.concatenate(([0], np.flatnonzero(np.diff(i)) + 1))
                        sums[i[at]] += np.add.reduceat(e[:, None] * fj - lam * fi, at, axis=0)
                _write(f"{folder}/{turn + 1}/{b}", f + gamma * sums)
                yield pa.record_batch([pa.array([b], pa.int32())], names=["b"])

    return run


def _end(folder: str, k: int, turn: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for x in batches:
            for b in x.column("b").to_pylist():
                ids, f = _read(f"{folder}/ids/{b}", np.int64), _read(f"{folder}/{turn}/{b}", np.float64)
                for lo in range(0, len(ids), CHUNK):
                    part = ids[lo : lo + CHUNK]
                    vectors = pa.ListArray.from_arrays(np.arange(len(part) + 1, dtype=np.int32) * k, pa.array(f[lo * k : (lo + CHUNK) * k]))
                    yield pa.record_batch([pa.array(part), vectors], names=["node", "f"])

    return run


def gather_rounds(ratings: DataFrame, k: int, gamma: float, lam: float, rounds: int) -> Outcome:
    """Batch gradient descent, synchronous: the steps of ``gradient_rounds`` without a join in each round.

    Nodes and their ratings are dealt to blocks once and lie in files of the
    shared folder; a round reads the vectors of the last and writes its own.
    """
    spark = ratings.sparkSession
    r = stash(ratings.select("src", "dst", "rating"), "ratings")
    n = r.count()
    m = max(spark.sparkContext.defaultParallelism, -(-2 * n // READS))
    folder = new_path(spark, "gather")
    block = lambda c: F.pmod(F.xxhash64(c), F.lit(m)).cast("int")
    nodes = r.select(F.explode(F.array("src", "dst")).alias("node")).distinct().select(block("node").alias("b"), "node", start_vector("node", k).alias("f"))
    begun = stash(nodes.repartitionById(m, F.col("b")).mapInArrow(_begin(folder), "b int"), "begun")
    blocks = sorted(x.b for x in begun.collect())  # a row for each block
    discard(begun)
    if blocks:
        both = r.select("src", "dst", "rating").union(r.select("dst", "src", "rating")).toDF("node", "other", "rating")
        both = both.select(block("node").alias("b"), block("other").alias("c"), "node", "other", F.col("rating").cast("double").alias("rating"))
        discard(stash(both.repartitionById(m, F.col("b")).mapInArrow(_deal(folder, blocks), "b int"), "dealt"))
    discard(r)
    home = spark.createDataFrame([(b,) for b in blocks], "b int").repartitionById(m, F.col("b"))
    for turn in range(rounds if blocks else 0):
        discard(stash(home.mapInArrow(_round(folder, blocks, k, gamma, lam, turn), "b int"), "round"))
        remove(spark, f"{folder}/{turn}")
    f = stash(home.mapInArrow(_end(folder, k, rounds), "node long, f array<double>"), "factors")
    remove(spark, folder)
    return Outcome(f, rounds, 2 * n * rounds)
