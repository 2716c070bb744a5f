"""Connected components by alternating large-star and small-star steps.

A published map/reduce technique: every step replaces edges by edges to the
smallest neighbour, so the edge set never grows and the number of steps is
logarithmic in the diameter in practice.  All steps are joins and partial
aggregations; no neighbour list is ever collected.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from ..storage import discard, stash


#: Edges (16 bytes each) that one task may join; counted before, larger inputs take the rounds.
LOCAL = 250_000


def _join_all(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    parts = list(batches)
    a, b = (np.concatenate([x.column(k).to_numpy() for x in parts]) if parts else np.zeros(0, np.int64) for k in (0, 1))
    ids, at = np.unique(np.concatenate((a, b)), return_inverse=True)
    a, b, root = at[: len(a)], at[len(a) :], np.arange(len(ids))
    while len(a):
        x, y = root[a], root[b]
        apart = x != y
        a, b, x, y = a[apart], b[apart], x[apart], y[apart]
        np.minimum.at(root, np.maximum(x, y), np.minimum(x, y))
        while not (root[root] == root).all():
            root = root[root]
    yield pa.record_batch([pa.array(ids), pa.array(ids[root])], names=["node", "component"])


def _attach_min(both: DataFrame) -> DataFrame:
    low = both.groupBy("u").agg(F.min("v").alias("m"))
    return both.join(low, "u").withColumn("m", F.least("u", "m"))


def star_components(edges: DataFrame, max_rounds: int = 60, local: int = LOCAL) -> DataFrame:
    """``edges(a, b)`` to ``(node, component)`` with the smallest id as label.

    Only nodes that occur in an edge are returned.  Null ends are dropped,
    repeated edges and self loops change nothing, an empty input gives an
    empty output.
    """
    e = edges.select(F.least("a", "b").alias("v"), F.greatest("a", "b").alias("u"))
    loops = e.where("u = v").select(F.col("u").alias("node"))
    cur = stash(e.where("u > v").distinct(), "star")
    if cur.count() <= local:
        # One bounded task instead of many short jobs.
        both = cur.select(F.col("v").alias("a"), F.col("u").alias("b")).union(loops.select("node", "node"))
        return both.distinct().repartition(1).mapInArrow(_join_all, "node long, component long")
    seen = None
    for _ in range(max_rounds):
        both = cur.union(cur.select(F.col("u").alias("v"), F.col("v").alias("u")).select("v", "u"))
        large = _attach_min(both).where("v > u").select(F.col("m").alias("v"), F.col("v").alias("u")).where("u > v").distinct()
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        pairs = large.join(low, "u")
        small = pairs.where("v > m").select(F.col("m").alias("v"), F.col("v").alias("u")).union(
            low.select(F.col("m").alias("v"), "u")
        )
        nxt = stash(small.distinct(), "star")
        state = nxt.agg(F.count(F.lit(1)), F.sum(F.hash("u", "v").cast("long")), F.sum("v"), F.sum("u")).first()
        discard(cur)
        cur = nxt
        if tuple(state) == seen:
            break
        seen = tuple(state)
    else:
        raise RuntimeError(f"components are not settled after {max_rounds} steps")
    out = cur.groupBy("u").agg(F.min("v").alias("component")).select(F.col("u").alias("node"), "component")
    roots = cur.select(F.col("v").alias("node"), F.col("v").alias("component")).union(
        loops.select("node", F.col("node").alias("component"))
    )
    return out.union(roots).groupBy("node").agg(F.min("component").alias("component"))
