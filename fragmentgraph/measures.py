"""Costs of runs: time, rounds, rows and bytes shipped, work, skew, scale."""

from __future__ import annotations

import statistics
import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, functions as F

from .model import Graph
from .runtime.rounds import RunResult

#: Bytes of a message of one number: fragment, query, node and value.
MAIL_BYTES = 4 + 4 + 8 + 8


def timed(fn: Callable, repeat: int = 5) -> float:
    """Mean seconds of ``repeat`` calls."""
    out = []
    for _ in range(repeat):
        t = time.perf_counter()
        fn()
        out.append(time.perf_counter() - t)
    return statistics.mean(out)


def round_table(spark: SparkSession, r: RunResult) -> DataFrame:
    rows = [(x["round"], x["active"], x["mail_rows"], x["mail_bytes"], x["changed"], x["touched"], x["millis"]) for x in r.metrics]
    return spark.createDataFrame(rows, "round int, active long, mail_rows long, mail_bytes long, changed_slots long, touched long, millis long")


def bytes_shipped(r: RunResult) -> int:
    """Bytes of all mail as the fragments got it: rows with their values; Spark's shuffle bytes are another measure."""
    return sum(x["mail_bytes"] for x in r.metrics)


def message_bytes(o, k: int = 0) -> int:
    """Bytes of a baseline's messages: of one number, or of a vector of ``k``."""
    return o.messages * (MAIL_BYTES + 8 * max(0, k - 1))


def border_by_fragments(g: Graph, owners: Callable, many: tuple[int, ...]) -> DataFrame:
    """``m, border``: border nodes of a graph dealt to ever more fragments."""
    out = None
    for m in many:
        o = owners(g, m)
        e = g.edges.join(o.toDF("src", "a"), "src").join(o.toDF("dst", "b"), "dst").where("a <> b")
        row = e.select(F.explode(F.array("src", "dst")).alias("node")).agg(F.lit(m).alias("m"), F.countDistinct("node").alias("border"))
        out = row if out is None else out.union(row)
    return out


def ingest(spark: SparkSession, old: DataFrame, edges: DataFrame) -> DataFrame:
    """``edges, seconds, edges_a_second`` of one batch of inserts into known components."""
    from .incremental import components_insert

    n = edges.count()
    t = time.perf_counter()
    components_insert(old, edges).df.count()
    t = time.perf_counter() - t
    return spark.createDataFrame([(n, t, n / t)], "edges long, seconds double, edges_a_second double")


def boundedness(r: RunResult) -> list[float]:
    """Work of each incremental round over its mail and changed slots."""
    return [x["touched"] / max(1, x["mail_rows"] + x["changed"]) for x in r.metrics[1:]]


def skew(r: RunResult) -> float:
    """The slowest fragment's time over the mean, in the heaviest round."""
    x = max(r.metrics, key=lambda m: m["slowest"])
    return x["slowest"] / max(x["mean"], 1e-9)


def speedup(seconds: dict[int, float]) -> dict[int, float]:
    """Time with the fewest workers over the time with n."""
    base = seconds[min(seconds)]
    return {n: base / s for n, s in seconds.items()}


def scaleup(seconds: dict[int, float]) -> dict[int, float]:
    """Time of (1 worker, graph) over time of (k workers, k times the graph); 1 is ideal."""
    base = seconds[min(seconds)]
    return {k: base / s for k, s in seconds.items()}


def ratio_table(spark: SparkSession, reference: str, seconds: dict[str, float], shipped: dict[str, float]) -> DataFrame:
    """How many times faster the reference is, and its share of each engine's bytes."""
    rows = [(k, seconds[k] / seconds[reference], 100.0 * shipped[reference] / max(1, shipped[k])) for k in seconds if k != reference]
    return spark.createDataFrame(rows, "engine string, times_faster double, bytes_percent double")


def partition_time(fn: Callable) -> tuple[float, object]:
    t = time.perf_counter()
    out = fn()
    return time.perf_counter() - t, out
