"""Streams of events and edges: windows, joins, state, and answers kept up to date."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, functions as F

from .. import graphs, incremental
from ..registry import Registry
from ..sources.tables import table
from ..storage import new_path, stash

REG = Registry()
_DDL = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def events_as_files(spark: SparkSession, d: str, files: int = 4, late: bool = False) -> str:
    """The events in ``files`` files in order; ``late`` puts one in twenty at the end."""
    path = new_path(spark, "feed")
    e = table(spark, d, "events")
    top = e.agg(F.max("event_id")).first()[0] + 1
    k = F.floor(F.col("event_id") * files / top).cast("int")
    if late:
        k = F.when(F.col("event_id") % 20 == 0, F.lit(files)).otherwise(k)
    for i in range(files + late):
        e.where(k == i).coalesce(1).write.mode("append").parquet(path)
    return path


def deltas(spark: SparkSession, path: str, ddl: str = _DDL) -> DataFrame:
    """New files as they arrive, a file a batch."""
    return spark.readStream.schema(ddl).option("maxFilesPerTrigger", 1).parquet(path)


def drain(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Run a stream over what is there and return its sink."""
    spark = stream.sparkSession
    if mode == "append":
        out = new_path(spark, "sink")
        stream.writeStream.format("parquet").option("checkpointLocation", new_path(spark, "progress")).option("path", out).outputMode("append").trigger(availableNow=True).start().awaitTermination()
        return spark.read.schema(stream.schema).parquet(out)
    name = f"sink_{uuid.uuid4().hex[:12]}"
    stream.writeStream.format("memory").queryName(name).option("checkpointLocation", new_path(spark, "progress")).outputMode(mode).trigger(availableNow=True).start().awaitTermination()
    return spark.table(name)


def _events(spark: SparkSession, d: str, late: bool = False) -> DataFrame:
    return deltas(spark, events_as_files(spark, d, late=late)).withColumn("at", F.col("ts").cast("timestamp"))


def _windowed(window: Callable, *keys: str):
    def go(spark: SparkSession, d: str) -> DataFrame:
        g = _events(spark, d).withWatermark("at", "2 hours").groupBy(window().alias("w"), *keys).agg(F.count(F.lit(1)).alias("n"))
        return drain(g.select(F.unix_timestamp("w.start").alias("start"), *keys, "n"), "complete")

    return go


_T = "floor(epoch(ts))::BIGINT"
REG.add("stream_tumbling", _windowed(lambda: F.window("at", "1 hour"), "event_type"), f"SELECT {_T} // 3600 * 3600 AS start, event_type, count(*) AS n FROM events GROUP BY ALL")
REG.add("stream_sliding", _windowed(lambda: F.window("at", "6 hours", "1 hour")), f"SELECT ({_T} // 3600 - k) * 3600 AS start, count(*) AS n FROM events, range(6) t(k) GROUP BY ALL")


@REG("stream_session", "SELECT user_id, min(sec) AS start, count(*) AS n FROM (SELECT user_id, sec, sum(new) OVER (PARTITION BY user_id ORDER BY stamp) AS s FROM (SELECT user_id, ts AS stamp, floor(epoch(ts))::BIGINT AS sec, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) >= INTERVAL 6 HOUR THEN 1 ELSE 0 END AS new FROM events)) GROUP BY user_id, s")
def stream_session(spark: SparkSession, d: str) -> DataFrame:
    g = _events(spark, d).withWatermark("at", "2 hours").groupBy("user_id", F.session_window("at", "6 hours").alias("w")).agg(F.count(F.lit(1)).alias("n"))
    return drain(g.select("user_id", F.unix_timestamp("w.start").alias("start"), "n"), "complete")


@REG("stream_watermark_late")
def stream_watermark_late(spark: SparkSession, d: str) -> DataFrame:
    """Hourly counts with late rows: those behind the watermark are dropped."""
    g = _events(spark, d, late=True).withWatermark("at", "2 hours").groupBy(F.window("at", "1 hour").alias("w")).agg(F.count(F.lit(1)).alias("n"))
    return drain(g.select(F.unix_timestamp("w.start").alias("start"), "n"))


@REG("stream_dedup", "SELECT count(*) AS n FROM events")
def stream_dedup(spark: SparkSession, d: str) -> DataFrame:
    e = _events(spark, d)
    twice = e.withColumn("copy", F.explode(F.array(F.lit(1), F.lit(2)))).withWatermark("at", "2 hours").dropDuplicatesWithinWatermark(["event_id"])
    return drain(twice.select("event_id")).agg(F.count(F.lit(1)).alias("n"))


@REG("stream_join", "SELECT c.event_id AS click, p.event_id AS buy FROM (SELECT * FROM events WHERE event_type = 'click') c JOIN (SELECT * FROM events WHERE event_type = 'purchase') p ON c.user_id = p.user_id AND p.ts >= c.ts AND p.ts <= c.ts + INTERVAL 1 HOUR")
def stream_join(spark: SparkSession, d: str) -> DataFrame:
    path = events_as_files(spark, d)
    side = lambda kind, a, b: deltas(spark, path).where(F.col("event_type") == kind).select(F.col("event_id").alias(a), "user_id", F.col("ts").cast("timestamp").alias(b)).withWatermark(b, "2 hours")
    c, p = side("click", "click", "t1"), side("purchase", "buy", "t2").withColumnRenamed("user_id", "u2")
    return drain(c.join(p, F.expr("user_id = u2 and t2 >= t1 and t2 <= t1 + interval 1 hour")).select("click", "buy"))


@REG("stream_static_join", "SELECT c_mktsegment, count(*) AS n FROM events JOIN customer ON c_custkey = user_id GROUP BY 1")
def stream_static_join(spark: SparkSession, d: str) -> DataFrame:
    c = table(spark, d, "customer").select("c_custkey", "c_mktsegment")
    return drain(_events(spark, d).join(c, F.col("user_id") == F.col("c_custkey")).groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("n")), "complete")


def _edge_feed(spark: SparkSession, d: str) -> DataFrame:
    path = new_path(spark, "edges")
    e = graphs.sparse(spark, d).edges
    for i in range(3):
        e.where(F.col("src") % 3 == i).coalesce(1).write.mode("append").parquet(path)
    return deltas(spark, path, "src long, dst long, weight long")


@REG("stream_edges")
def stream_edges(spark: SparkSession, d: str) -> DataFrame:
    return drain(_edge_feed(spark, d))


@REG("stream_file_source")
def stream_file_source(spark: SparkSession, d: str) -> DataFrame:
    return drain(_events(spark, d).select("event_id", "user_id"))


def components_of_stream(edges: DataFrame) -> DataFrame:
    """``node, cid`` after every batch of arriving edges was absorbed."""
    spark = edges.sparkSession
    now = {"df": spark.createDataFrame([], "node long, cid long")}

    def absorb(batch: DataFrame, _: int) -> None:
        now["df"] = incremental.components_insert(now["df"], stash(batch, "batch")).df

    edges.writeStream.foreachBatch(absorb).option("checkpointLocation", new_path(spark, "progress")).trigger(availableNow=True).start().awaitTermination()
    return now["df"]


REG.add("stream_components", lambda s, d: components_of_stream(_edge_feed(s, d)))


@REG("stream_sssp")
def stream_sssp(spark: SparkSession, d: str) -> DataFrame:
    """Distances kept up while edges arrive: each batch seeds the search with its improvements."""
    from .. import fragments, partition
    from ..model import Graph

    g = graphs.sparse(spark, d)
    low, v = g.edges.agg(F.min("src")).first()[0], stash(g.vertices(), "nodes")
    now = {"edges": None, "dist": v.select(F.col("id").alias("node"), F.when(F.col("id") == low, F.lit(0).cast("long")).alias("dist"))}

    def absorb(batch: DataFrame, _: int) -> None:
        batch = stash(batch.select("src", "dst", "weight"), "batch")
        now["edges"] = batch if now["edges"] is None else now["edges"].union(batch)
        grown = Graph(now["edges"], False, v)
        fg = fragments.build(grown, partition.by_range(grown, 4), 4)
        now["dist"] = stash(incremental.paths_insert(fg, now["dist"], batch, low).df, "dist")

    _edge_feed(spark, d).writeStream.foreachBatch(absorb).option("checkpointLocation", new_path(spark, "progress")).trigger(availableNow=True).start().awaitTermination()
    return now["dist"]


@REG("stream_state_custom")
def stream_state_custom(spark: SparkSession, d: str) -> DataFrame:
    """Edges from each event to the user's next one, from per-user state of one event."""
    import pandas as pd

    def link(key, frames, state):
        last = state.get[0] if state.exists else None
        e = pd.concat(list(frames)).sort_values(["at", "event_id"])
        ids = e["event_id"].tolist()
        chain = ([last] if last is not None else []) + ids
        state.update((int(ids[-1]),))
        yield pd.DataFrame({"src": chain[:-1], "dst": chain[1:]}, dtype="int64")

    e = _events(spark, d).select("user_id", "event_id", "at")
    return drain(e.groupBy("user_id").applyInPandasWithState(link, "src long, dst long", "last long", "append", "NoTimeout"))


