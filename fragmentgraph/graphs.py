"""Graphs on the given tables, defined so that SQL gives the same edges."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window, functions as F

from .model import Graph, global_id
from .nearest import nearest
from .sources.tables import table


def _seconds(ts: Column) -> Column:
    return F.unix_timestamp(ts.cast("timestamp"))


def trade_pairs(spark: SparkSession, d: str) -> DataFrame:
    """(o_custkey, l_partkey, q, disc): the least quantity and discount of each pair."""
    o, l = table(spark, d, "orders"), table(spark, d, "lineitem")  # noqa: E741
    j = o.select("o_orderkey", "o_custkey").join(l.select("l_orderkey", "l_partkey", "l_quantity", "l_discount"), F.col("o_orderkey") == F.col("l_orderkey"))
    return j.groupBy("o_custkey", "l_partkey").agg(F.min("l_quantity").cast("long").alias("q"), F.min("l_discount").alias("disc"))


def trade(spark: SparkSession, d: str) -> Graph:
    p = trade_pairs(spark, d)
    return Graph(p.select(global_id("customer", F.col("o_custkey")).alias("src"), global_id("part", F.col("l_partkey")).alias("dst"), F.col("q").alias("weight")))


def trade100(spark: SparkSession, d: str) -> Graph:
    g = trade(spark, d)
    label = F.concat(F.lit("L"), (((F.col("id") % 1000003) * 7919 + 17) % 100).cast("string"))
    return Graph(g.arcs().distinct(), True, g.vertices().select("id", label.alias("label")))


def sparse(spark: SparkSession, d: str, least: int = 49) -> Graph:
    o, l = table(spark, d, "orders"), table(spark, d, "lineitem")  # noqa: E741
    l = l.where(F.col("l_quantity") >= least).select("l_orderkey", "l_partkey")  # noqa: E741
    j = o.select("o_orderkey", "o_custkey").join(l, F.col("o_orderkey") == F.col("l_orderkey"))
    return Graph(j.select(global_id("customer", F.col("o_custkey")).alias("src"), global_id("part", F.col("l_partkey")).alias("dst"), F.lit(1).cast("long").alias("weight")).distinct())


def road(spark: SparkSession, d: str) -> Graph:
    """Events: next of the day, and same rank of the next day."""
    e = table(spark, d, "events").select("event_id", "ts")
    e = e.select("event_id", _seconds(F.col("ts")).alias("sec"), F.to_date("ts").alias("day"), "ts")
    by_day = Window.partitionBy("day").orderBy("ts", "event_id")
    e = e.withColumn("rank", F.row_number().over(by_day))
    nxt = e.select("event_id", (F.lead("event_id").over(by_day)).alias("to"), (F.lead("sec").over(by_day) - F.col("sec") + 1).alias("weight")).where("to is not null")
    other = e.select(F.col("event_id").alias("to"), F.col("sec").alias("sec2"), F.date_sub("day", 1).alias("day"), "rank")
    down = e.join(other, ["day", "rank"]).select("event_id", "to", (F.lit(1) + (F.col("sec2") - F.col("sec")) % 3600).alias("weight"))
    out = nxt.union(down)
    return Graph(out.select(global_id("event", F.col("event_id")).alias("src"), global_id("event", F.col("to")).alias("dst"), F.col("weight").cast("long").alias("weight")))


def chain(spark: SparkSession, d: str) -> Graph:
    """Each event to the next of its user, directed."""
    e = table(spark, d, "events").select("event_id", "user_id", "ts", _seconds(F.col("ts")).alias("sec"))
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    out = e.select("event_id", F.lead("event_id").over(w).alias("to"), (F.lead("sec").over(w) - F.col("sec") + 1).cast("long").alias("weight")).where("to is not null")
    return Graph(out.select(global_id("event", F.col("event_id")).alias("src"), global_id("event", F.col("to")).alias("dst"), "weight"), True)


def page_links(spark: SparkSession, d: str) -> DataFrame:
    """(page_id, href): distinct root-relative links."""
    p = table(spark, d, "pages").select("page_id", F.explode(F.regexp_extract_all("html", F.lit('href="(/[^"]*)"'), 1)).alias("href"))
    return p.distinct()


def path_id(href: Column) -> Column:
    """A number for a path: the first 9 hex digits of its digest, the same in SQL."""
    return global_id("path", F.conv(F.substring(F.md5(href), 1, 9), 16, 10))


def web(spark: SparkSession, d: str) -> Graph:
    p = page_links(spark, d)
    return Graph(p.select(global_id("page", F.col("page_id")).alias("src"), path_id(F.col("href")).alias("dst"), F.lit(1).cast("long").alias("weight")).distinct())


def kb(spark: SparkSession, d: str, coarse: bool = True) -> Graph:
    """Typed directed edges between regions, nations, customers, suppliers, parts and orders."""
    t = lambda n: table(spark, d, n)
    gid = lambda k, c: global_id(k, F.col(c))
    o, l = t("orders"), t("lineitem")  # noqa: E741
    ol = o.select("o_orderkey").join(l.select("l_orderkey", "l_partkey", "l_suppkey"), F.col("o_orderkey") == F.col("l_orderkey"))
    edges = [
        o.select(gid("customer", "o_custkey"), gid("order", "o_orderkey")),
        o.select(gid("order", "o_orderkey"), gid("customer", "o_custkey")),
        ol.select(gid("order", "o_orderkey"), gid("part", "l_partkey")),
        ol.select(gid("order", "o_orderkey"), gid("supplier", "l_suppkey")),
        ol.select(gid("supplier", "l_suppkey"), gid("part", "l_partkey")),
        t("supplier").select(gid("supplier", "s_suppkey"), gid("nation", "s_nationkey")),
        t("customer").select(gid("customer", "c_custkey"), gid("nation", "c_nationkey")),
        t("nation").select(gid("nation", "n_nationkey"), gid("region", "n_regionkey")),
    ]
    e = edges[0].toDF("src", "dst")
    for x in edges[1:]:
        e = e.union(x.toDF("src", "dst"))
    lab = F.concat_ws
    nodes = [
        t("region").select(gid("region", "r_regionkey"), lab(":", F.lit("region"), "r_name")),
        t("nation").select(gid("nation", "n_nationkey"), F.lit("nation") if coarse else lab(":", F.lit("nation"), "n_name")),
        t("customer").select(gid("customer", "c_custkey"), lab(":", F.lit("customer"), "c_mktsegment")),
        t("supplier").select(gid("supplier", "s_suppkey"), F.lit("supplier")),
        t("part").select(gid("part", "p_partkey"), lab(":", F.lit("part"), "p_brand") if coarse else lab(":", F.lit("part"), "p_brand", "p_type")),
        o.select(gid("order", "o_orderkey"), lab(":", F.lit("order"), "o_orderstatus") if coarse else lab(":", F.lit("order"), "o_orderstatus", "o_orderpriority")),
    ]
    n = nodes[0].toDF("id", "label")
    for x in nodes[1:]:
        n = n.union(x.toDF("id", "label"))
    return Graph(e.distinct().withColumn("weight", F.lit(1).cast("long")), True, n)


def doccopy(spark: SparkSession, d: str) -> Graph:
    """Documents that share a trimmed line of 20 or more characters, a star for each line."""
    doc = table(spark, d, "documents").select("doc_id", F.explode(F.split("text", "\n")).alias("line"))
    doc = doc.select("doc_id", F.trim("line").alias("line")).where(F.char_length("line") >= 20).distinct()
    k = doc.groupBy("line").agg(F.min("doc_id").alias("low"), F.count(F.lit(1)).alias("n")).where("n >= 2")
    e = doc.join(k, "line").where("doc_id > low").select(global_id("document", F.col("low")).alias("src"), global_id("document", F.col("doc_id")).alias("dst")).distinct()
    return Graph(e.withColumn("weight", F.lit(1).cast("long")))


def thread(spark: SparkSession, d: str) -> Graph:
    """Turn t to turn t + 1 of a conversation; a turn's key is conversation * 1000 + turn."""
    c = table(spark, d, "conversations").select((F.col("conv_id") * 1000 + F.col("turn")).alias("k"), "conv_id", "turn")
    nxt = c.select(F.col("k").alias("k2"), "conv_id", (F.col("turn") - 1).alias("turn"))
    e = c.join(nxt, ["conv_id", "turn"]).select(global_id("turn", F.col("k")).alias("src"), global_id("turn", F.col("k2")).alias("dst"))
    nodes = c.select(global_id("turn", F.col("k")).alias("id"), F.lit(None).cast("string").alias("label"))
    return Graph(e.withColumn("weight", F.lit(1).cast("long")), False, nodes)


def knn(spark: SparkSession, d: str, k: int = 3) -> Graph:
    """Exact top-k cosine neighbours of every vector."""
    v = table(spark, d, "embeddings").select(F.col("vec_id").alias("id"), F.col("embedding").alias("x"))
    top = nearest(v, v, k, others=True, unit=True)
    return Graph(top.select(global_id("vector", F.col("src")).alias("src"), global_id("vector", F.col("dst")).alias("dst"), F.lit(1).cast("long").alias("weight")))


def ratings(spark: SparkSession, d: str) -> DataFrame:
    """(src, dst, rating_raw, rating, test): planted ratings of customers for parts."""
    p = trade_pairs(spark, d)
    seg = table(spark, d, "customer").select("c_custkey", "c_mktsegment")
    typ = table(spark, d, "part").select("p_partkey", "p_type")
    rank = lambda t, c, out: t.select(c).distinct().withColumn(out, F.dense_rank().over(Window.orderBy(c)) - 1)  # noqa: E731  a row for each segment or type
    s, y = rank(seg, "c_mktsegment", "g"), rank(typ, "p_type", "h")
    j = p.join(seg.join(F.broadcast(s), "c_mktsegment"), F.col("o_custkey") == F.col("c_custkey")).join(typ.join(F.broadcast(y), "p_type"), F.col("l_partkey") == F.col("p_partkey"))
    planted = F.lit(1.0) + ((2 * F.col("g") + 3 * F.col("h") + F.col("g") * F.col("h")) % 5).cast("double") + 10 * (F.col("disc") - 0.05)
    return j.select(
        global_id("customer", F.col("o_custkey")).alias("src"), global_id("part", F.col("l_partkey")).alias("dst"),
        F.col("q").alias("rating_raw"), planted.alias("rating"), ((31 * F.col("o_custkey") + 17 * F.col("l_partkey")) % 10 == 0).alias("test"),
    )


def grow(g: Graph, k: int) -> Graph:
    """``k`` replicas of a graph, bridged in a row; edges per node stay as they are."""
    copies = F.explode(F.sequence(F.lit(0).cast("long"), F.lit(k - 1).cast("long"))).alias("copy")
    off = F.col("copy") * (1 << 48)
    e = g.edges.select("src", "dst", "weight", copies).select((F.col("src") + off).alias("src"), (F.col("dst") + off).alias("dst"), "weight")
    low = g.edges.agg(F.min("src").alias("s")).select("s", copies).where("copy > 0")
    bridge = low.select((F.col("s") + off - (1 << 48)).alias("src"), (F.col("s") + off).alias("dst"), F.lit(1).cast("long").alias("weight"))
    return Graph(e.union(bridge), g.directed)
