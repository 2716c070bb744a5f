"""Relational work around graphs: scans, filters, joins, aggregates, windows, sets, functions."""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession, Window, functions as F

from .. import graphs
from ..model import global_id
from ..plans import sql as S
from ..registry import Registry
from ..sources import tables
from ..sources.tables import table
from ..storage import new_path

REG = Registry()


def n_rows():
    return F.count(F.lit(1)).alias("n")


def t(name: str):
    return lambda s, d: table(s, d, name)


def q(name: str, fn, sql: str) -> None:
    REG.add(name, fn, sql)


def _edges(s: SparkSession, d: str) -> DataFrame:
    return graphs.sparse(s, d).edges


# Scans, sources, sinks.
q("scan_parquet", lambda s, d: table(s, d, "nation").select("n_nationkey", "n_name"), "SELECT n_nationkey, n_name FROM nation")


def _round_trip(fmt: str):
    def go(s: SparkSession, d: str) -> DataFrame:
        path = new_path(s, fmt)
        tables.write_edges(_edges(s, d), path, fmt)
        return tables.edge_list(s, path, fmt)

    return go


for _f in ("csv", "json", "orc"):
    q(f"scan_{_f}_roundtrip", _round_trip(_f), S.SPARSE)


def _adjacency(s: SparkSession, d: str) -> DataFrame:
    path = new_path(s, "adjacency")
    tables.write_adjacency_text(_edges(s, d), path)
    return tables.adjacency_text(s, path)


q("scan_adjacency_text", _adjacency, S.SPARSE)

# Projections and filters.
E = f"({S.SPARSE}) e"
q("proj_edge_reverse", lambda s, d: _edges(s, d).select(F.col("dst").alias("src"), F.col("src").alias("dst")), f"SELECT dst AS src, src AS dst FROM {E}")
q("filter_label_in", lambda s, d: table(s, d, "customer").where(F.col("c_mktsegment").isin("BUILDING", "MACHINERY")).select("c_custkey"), "SELECT c_custkey FROM customer WHERE c_mktsegment IN ('BUILDING', 'MACHINERY')")
q("filter_weight_between", lambda s, d: graphs.trade(s, d).edges.where(F.col("weight").between(5, 9)), f"SELECT * FROM ({S.TRADE}) WHERE weight BETWEEN 5 AND 9")
q("filter_null_rating", lambda s, d: graphs.ratings(s, d).select("src", "dst", F.when(~F.col("test"), F.col("rating_raw")).alias("r")).where("r is null").select("src", "dst"), f"SELECT src, dst FROM ({S.RATINGS}) WHERE test")
q("filter_like_path", lambda s, d: graphs.page_links(s, d).where(F.col("href").like("/t%")), f"SELECT page_id, href FROM ({S.LINKS}) WHERE href LIKE '/t%'")
q("filter_rlike_url", lambda s, d: table(s, d, "pages").where(F.col("url").rlike(r"example\.(net|org)/")).select("page_id"), r"SELECT page_id FROM pages WHERE regexp_matches(url, 'example\.(net|org)/')")


def _induced(s: SparkSession, d: str) -> DataFrame:
    e = _edges(s, d)
    keep = e.select(F.explode(F.array("src", "dst")).alias("id")).distinct().where("id % 3 = 0")
    return e.join(keep.withColumnRenamed("id", "src"), "src", "left_semi").join(keep.withColumnRenamed("id", "dst"), "dst", "left_semi")


q("subgraph_induced", _induced, f"SELECT * FROM {E} WHERE src % 3 = 0 AND dst % 3 = 0")
q("undirected_normalise", lambda s, d: graphs.trade(s, d).arcs().select(F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst")).dropDuplicates(), f"SELECT DISTINCT least(src, dst) AS src, greatest(src, dst) AS dst FROM ({S.TRADE})")
q("dedupe_parallel_edges_min", lambda s, d: graphs.trade_pairs(s, d).select("o_custkey", "l_partkey", "q"), f"SELECT o_custkey, l_partkey, q FROM ({S.PAIRS})")
q("self_loop_drop", lambda s, d: table(s, d, "lineitem").select((F.col("l_orderkey") % 50).alias("src"), (F.col("l_partkey") % 50).alias("dst")).where("src <> dst").distinct(), "SELECT DISTINCT l_orderkey % 50 AS src, l_partkey % 50 AS dst FROM lineitem WHERE l_orderkey % 50 <> l_partkey % 50")

# Joins.
_OWN_SQL = f"SELECT id AS node, (id % 1099511627776 % 8)::INTEGER AS fid FROM ({S.nodes(S.SPARSE)})"


def _own(s: SparkSession, d: str) -> DataFrame:
    return graphs.sparse(s, d).vertices().select(F.col("id").alias("src"), (F.col("id") % (1 << 40) % 8).cast("int").alias("fid"))


q("join_equi_hash", lambda s, d: _edges(s, d).join(_own(s, d).hint("shuffle_hash"), "src").groupBy("fid").agg(n_rows()), f"SELECT fid, count(*) AS n FROM {E} JOIN ({_OWN_SQL}) o ON o.node = e.src GROUP BY fid")
q("join_sort_merge", lambda s, d: _edges(s, d).select("src", F.col("dst").alias("mid")).hint("merge").join(_edges(s, d).select(F.col("src").alias("other"), F.col("dst").alias("mid")), "mid").where("src < other").groupBy("mid").agg(n_rows()), f"SELECT a.dst AS mid, count(*) AS n FROM ({S.SPARSE}) a JOIN ({S.SPARSE}) b ON a.dst = b.dst AND a.src < b.src GROUP BY a.dst")
q("join_broadcast", lambda s, d: table(s, d, "customer").join(F.broadcast(table(s, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(n_rows()), "SELECT n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY n_name")
q("join_left_outer", lambda s, d: table(s, d, "customer").join(table(s, d, "orders"), F.col("c_custkey") == F.col("o_custkey"), "left").groupBy("c_custkey").agg(F.count("o_orderkey").alias("n")), "SELECT c_custkey, count(o_orderkey) AS n FROM customer LEFT JOIN orders ON c_custkey = o_custkey GROUP BY c_custkey")


def _boards(s: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    o = table(s, d, "orders").select(F.col("o_custkey").alias("slot"), F.round(F.col("o_totalprice") * 100).cast("long").alias("v"), F.year("o_orderdate").alias("y"))
    return o.where("y <= 1995").groupBy("slot").agg(F.min("v").alias("old")), o.where("y > 1995 and slot % 2 = 0").groupBy("slot").agg(F.min("v").alias("new"))


def _full(s: SparkSession, d: str) -> DataFrame:
    a, b = _boards(s, d)
    return a.join(b, "slot", "full").select("slot", "old", "new")


_BD = "WITH o AS (SELECT o_custkey AS slot, round(o_totalprice * 100)::BIGINT AS v, year(o_orderdate) AS y FROM orders), a AS (SELECT slot, min(v) AS old FROM o WHERE y <= 1995 GROUP BY slot), b AS (SELECT slot, min(v) AS new FROM o WHERE y > 1995 AND slot % 2 = 0 GROUP BY slot)"
q("join_full_outer", _full, f"{_BD} SELECT slot, old, new FROM a FULL JOIN b USING (slot)")
q("join_semi", lambda s, d: table(s, d, "part").join(table(s, d, "lineitem").where("l_quantity >= 49"), F.col("p_partkey") == F.col("l_partkey"), "left_semi").select("p_partkey"), "SELECT p_partkey FROM part WHERE p_partkey IN (SELECT l_partkey FROM lineitem WHERE l_quantity >= 49)")
q("join_anti", lambda s, d: table(s, d, "part").join(table(s, d, "lineitem").where("l_quantity >= 49"), F.col("p_partkey") == F.col("l_partkey"), "left_anti").select("p_partkey"), "SELECT p_partkey FROM part WHERE p_partkey NOT IN (SELECT l_partkey FROM lineitem WHERE l_quantity >= 49)")


def _range_join(s: SparkSession, d: str) -> DataFrame:
    """Pairs of events of one type whose values differ by at most 0.05: value buckets, then the exact test."""
    e = table(s, d, "events").where("event_type = 'purchase'").select("event_id", F.round(F.col("value") * 100).cast("long").alias("v"))
    a = e.select(F.col("event_id").alias("a"), F.col("v").alias("va"), F.explode(F.array(F.floor(F.col("v") / 5) - 1, F.floor(F.col("v") / 5), F.floor(F.col("v") / 5) + 1)).alias("k"))
    b = e.select(F.col("event_id").alias("b"), F.col("v").alias("vb"), F.floor(F.col("v") / 5).alias("k"))
    return a.join(b, "k").where("a < b and abs(va - vb) <= 5").groupBy("a").agg(n_rows())


q("join_theta_range", _range_join, "WITH e AS (SELECT event_id, round(value * 100)::BIGINT AS v FROM events WHERE event_type = 'purchase') SELECT x.event_id AS a, count(*) AS n FROM e x JOIN e y ON x.event_id < y.event_id AND abs(x.v - y.v) <= 5 GROUP BY 1")


def _interval(s: SparkSession, d: str) -> DataFrame:
    e = table(s, d, "events").select("event_id", "user_id", F.unix_timestamp(F.col("ts").cast("timestamp")).alias("sec"))
    a = e.select("user_id", F.col("event_id").alias("a"), F.col("sec").alias("s1"), F.explode(F.array(F.floor(F.col("sec") / 3600), F.floor(F.col("sec") / 3600) + 1)).alias("h"))
    b = e.select("user_id", F.col("event_id").alias("b"), F.col("sec").alias("s2"), F.floor(F.col("sec") / 3600).alias("h"))
    return a.join(b, ["user_id", "h"]).where("s2 > s1 and s2 - s1 <= 3600").select("a", "b")


_ES = "SELECT event_id, user_id, event_type, floor(epoch(ts))::BIGINT AS sec FROM events"
q("join_interval", _interval, f"WITH e AS ({_ES}) SELECT x.event_id AS a, y.event_id AS b FROM e x JOIN e y ON x.user_id = y.user_id AND y.sec > x.sec AND y.sec - x.sec <= 3600")


def _asof(s: SparkSession, d: str) -> DataFrame:
    """For each purchase the last click of the user before it."""
    e = table(s, d, "events").select("event_id", "user_id", "event_type", "ts")
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    return e.withColumn("click", F.last(F.when(F.col("event_type") == "click", F.col("event_id")), ignorenulls=True).over(w)).where("event_type = 'purchase'").select("event_id", "click")


q("join_asof", _asof, "SELECT p.event_id, c.event_id AS click FROM (SELECT * FROM events WHERE event_type = 'purchase') p ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'click') c ON p.user_id = c.user_id AND p.ts > c.ts")
q("join_nested_loop", lambda s, d: table(s, d, "region").select(F.col("r_regionkey").alias("a")).crossJoin(F.broadcast(table(s, d, "region").select(F.col("r_regionkey").alias("b")))).where("a < b"), "SELECT x.r_regionkey AS a, y.r_regionkey AS b FROM region x JOIN region y ON x.r_regionkey < y.r_regionkey")


def _null_safe(s: SparkSession, d: str) -> DataFrame:
    x = table(s, d, "part").select("p_partkey", F.when(F.col("p_size") > 5, F.col("p_brand")).alias("b"))
    y = x.groupBy(F.col("b").alias("b2")).agg(n_rows())
    return x.join(F.broadcast(y), F.col("b").eqNullSafe(F.col("b2"))).select("p_partkey", "n")


q("join_null_safe", _null_safe, "WITH x AS (SELECT p_partkey, CASE WHEN p_size > 5 THEN p_brand END AS b FROM part), y AS (SELECT b, count(*) AS n FROM x GROUP BY b) SELECT p_partkey, n FROM x JOIN y ON x.b IS NOT DISTINCT FROM y.b")


def _salted(s: SparkSession, d: str) -> DataFrame:
    """Edges join degrees; nodes above a degree are spread over 8 salts, others keep one."""
    e = graphs.trade(s, d).edges
    deg = e.groupBy("src").agg(F.count(F.lit(1)).alias("deg"))
    heavy = deg.where("deg > 60").select("src", F.lit(True).alias("hot"))
    salt = F.when(F.col("hot"), F.pmod(F.xxhash64("dst"), F.lit(8))).otherwise(F.lit(0))
    left = e.join(heavy, "src", "left").select("src", "dst", salt.alias("salt"))
    copies = F.explode(F.when(F.col("hot"), F.sequence(F.lit(0), F.lit(7))).otherwise(F.array(F.lit(0)))).alias("salt")
    right = deg.join(heavy, "src", "left").select("src", "deg", copies)
    return left.join(right, ["src", "salt"]).groupBy("src").agg(F.max("deg").alias("deg"), n_rows())


q("join_skew_salted", _salted, f"SELECT src, count(*) AS deg, count(*) AS n FROM ({S.TRADE}) GROUP BY src")
q("join_bloom_prefilter", lambda s, d: table(s, d, "lineitem").join(table(s, d, "orders").where("o_orderpriority = '1-URGENT' and o_totalprice > 300000").select("o_orderkey"), F.col("l_orderkey") == F.col("o_orderkey")).agg(n_rows()), "SELECT count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE o_orderpriority = '1-URGENT' AND o_totalprice > 300000")

# Aggregations.
q("agg_out_degree", lambda s, d: _edges(s, d).groupBy("src").agg(n_rows()), f"SELECT src, count(*) AS n FROM {E} GROUP BY src")
q("agg_in_degree", lambda s, d: _edges(s, d).groupBy("dst").agg(n_rows()), f"SELECT dst, count(*) AS n FROM {E} GROUP BY dst")
q("agg_degree_histogram", lambda s, d: _edges(s, d).groupBy("src").agg(F.count(F.lit(1)).alias("deg")).groupBy("deg").agg(n_rows()), f"SELECT deg, count(*) AS n FROM (SELECT src, count(*) AS deg FROM {E} GROUP BY src) GROUP BY deg")
q("agg_label_counts", lambda s, d: graphs.kb(s, d).nodes.groupBy("label").agg(n_rows()), f"SELECT label, count(*) AS n FROM ({S.KB_NODES}) GROUP BY label")
q("agg_distinct_neighbours", lambda s, d: table(s, d, "lineitem").groupBy("l_suppkey").agg(F.countDistinct("l_partkey").alias("n")), "SELECT l_suppkey, count(DISTINCT l_partkey) AS n FROM lineitem GROUP BY l_suppkey")
REG.add("agg_approx_neighbours", lambda s, d: table(s, d, "lineitem").groupBy("l_suppkey").agg(F.approx_count_distinct("l_partkey").alias("n")))
q("agg_rollup_geo", lambda s, d: table(s, d, "customer").join(F.broadcast(table(s, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).rollup("n_regionkey", "n_name", "c_mktsegment").agg(n_rows()), "SELECT n_regionkey, n_name, c_mktsegment, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY ROLLUP (n_regionkey, n_name, c_mktsegment)")
q("agg_cube_status_priority", lambda s, d: table(s, d, "orders").cube("o_orderstatus", "o_orderpriority").agg(n_rows()), "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY CUBE (o_orderstatus, o_orderpriority)")
q("agg_grouping_sets", lambda s, d: table(s, d, "part").groupingSets([["p_brand"], ["p_size"], []], "p_brand", "p_size").agg(n_rows()), "SELECT p_brand, p_size, count(*) AS n FROM part GROUP BY GROUPING SETS ((p_brand), (p_size), ())")
_TYPES = ("click", "error", "purchase", "signup", "view")
q("agg_pivot_event_type", lambda s, d: table(s, d, "events").groupBy("user_id").pivot("event_type", list(_TYPES)).agg(F.count(F.lit(1))).na.fill(0), "SELECT user_id, " + ", ".join(f"count(*) FILTER (WHERE event_type = '{x}') AS {x}" for x in _TYPES) + " FROM events GROUP BY user_id")
q("agg_filter_clause", lambda s, d: table(s, d, "orders").groupBy("o_orderpriority").agg(F.count_if(F.col("o_orderstatus") == "F").alias("f"), F.count_if(F.col("o_orderstatus") == "O").alias("o")), "SELECT o_orderpriority, count(*) FILTER (WHERE o_orderstatus = 'F') AS f, count(*) FILTER (WHERE o_orderstatus = 'O') AS o FROM orders GROUP BY 1")
q("agg_percentile_dist", lambda s, d: graphs.trade(s, d).edges.groupBy("src").agg(F.expr("round(percentile(weight, 0.5), 3)").alias("p50"), F.expr("round(percentile(weight, 0.9), 3)").alias("p90")), f"SELECT src, round(quantile_cont(weight, 0.5), 3) AS p50, round(quantile_cont(weight, 0.9), 3) AS p90 FROM ({S.TRADE}) GROUP BY src")
q("agg_collect_sorted", lambda s, d: _edges(s, d).groupBy("src").agg(F.concat_ws(",", F.transform(F.array_sort(F.collect_list("dst")), lambda x: x.cast("string"))).alias("adj")), f"SELECT src, string_agg(dst::VARCHAR, ',' ORDER BY dst) AS adj FROM {E} GROUP BY src")
q("agg_max_by_timestamp", lambda s, d: table(s, d, "events").groupBy("user_id").agg(F.max_by("event_id", "ts").alias("last_event")), "SELECT user_id, arg_max(event_id, ts) AS last_event FROM events GROUP BY user_id")
q("agg_bool_and", lambda s, d: table(s, d, "orders").groupBy("o_custkey").agg(F.bool_and(F.col("o_orderstatus") != "P").alias("ok")), "SELECT o_custkey, bool_and(o_orderstatus <> 'P') AS ok FROM orders GROUP BY 1")
q("agg_min_max", lambda s, d: graphs.trade(s, d).edges.groupBy("dst").agg(F.min("weight").alias("lo"), F.max("weight").alias("hi")), f"SELECT dst, min(weight) AS lo, max(weight) AS hi FROM ({S.TRADE}) GROUP BY dst")
q("agg_stats", lambda s, d: graphs.trade(s, d).edges.groupBy((F.col("src") % 10).alias("k")).agg(F.round(F.avg("weight"), 6).alias("mean"), F.round(F.stddev_pop("weight"), 6).alias("sd")), f"SELECT src % 10 AS k, round(avg(weight), 6) AS mean, round(stddev_pop(weight), 6) AS sd FROM ({S.TRADE}) GROUP BY 1")
q("agg_having", lambda s, d: _edges(s, d).groupBy("dst").agg(n_rows()).where("n >= 3"), f"SELECT dst, count(*) AS n FROM {E} GROUP BY dst HAVING count(*) >= 3")
q("agg_bitmap_or", lambda s, d: table(s, d, "lineitem").groupBy("l_orderkey").agg(F.bit_or(F.expr("shiftleft(1L, l_linenumber)")).alias("mask")), "SELECT l_orderkey, bit_or(1::BIGINT << l_linenumber) AS mask FROM lineitem GROUP BY 1")
REG.add("agg_histogram_sketch", lambda s, d: graphs.trade(s, d).edges.agg(F.histogram_numeric("weight", F.lit(8)).alias("h")).select(F.explode("h").alias("b")).select("b.x", "b.y"))

# Graph helpers.
_TE = f"SELECT DISTINCT src AS u, dst AS v FROM ({S.arcs(S.SPARSE)})"


def _two_hop(s: SparkSession, d: str) -> DataFrame:
    a = graphs.sparse(s, d).arcs().select("src", "dst").distinct()
    return a.select("src", F.col("dst").alias("m")).join(a.select(F.col("src").alias("m"), "dst"), "m").where("src < dst").select("src", "dst").distinct()


q("khop_neighbours", _two_hop, f"WITH a AS ({_TE}) SELECT DISTINCT x.u AS src, y.v AS dst FROM a x JOIN a y ON x.v = y.u AND x.u < y.v")


def _triangles(s: SparkSession, d: str) -> DataFrame:
    """Edges of customers of one nation who share a part; triangles by degree order."""
    e = _co(s, d)
    deg = e.select(F.explode(F.array("a", "b")).alias("v")).groupBy("v").count()
    o = e.join(deg.toDF("a", "da"), "a").join(deg.toDF("b", "db"), "b")
    first = (F.col("da") < F.col("db")) | ((F.col("da") == F.col("db")) & (F.col("a") < F.col("b")))
    o = o.select(F.when(first, F.col("a")).otherwise(F.col("b")).alias("x"), F.when(first, F.col("b")).otherwise(F.col("a")).alias("y")).distinct()
    w = o.toDF("x", "y").join(o.toDF("x", "z"), "x").where("y <> z")
    return w.join(o.toDF("y", "z"), ["y", "z"]).agg(n_rows())


def _co(s: SparkSession, d: str) -> DataFrame:
    e = _edges(s, d)
    return e.select(F.col("src").alias("a"), "dst").join(e.select(F.col("src").alias("b"), "dst"), "dst").where("a < b").select("a", "b").distinct()


_CO = f"SELECT DISTINCT x.src AS a, y.src AS b FROM ({S.SPARSE}) x JOIN ({S.SPARSE}) y ON x.dst = y.dst AND x.src < y.src"
q("triangle_count", _triangles, f"WITH c AS ({_CO}) SELECT count(*) AS n FROM c p JOIN c r ON p.b = r.a JOIN c s ON s.a = p.a AND s.b = r.b")
q("two_path_motif", lambda s, d: _edges(s, d).groupBy("dst").agg(F.count(F.lit(1)).alias("k")).agg(F.sum(F.expr("k * (k - 1) div 2")).alias("n")), f"SELECT sum(k * (k - 1) // 2)::BIGINT AS n FROM (SELECT dst, count(*) AS k FROM {E} GROUP BY dst)")
q("common_neighbours", lambda s, d: _edges(s, d).select(F.col("src").alias("a"), "dst").join(_edges(s, d).select(F.col("src").alias("b"), "dst"), "dst").where("a < b").groupBy("a", "b").agg(n_rows()), f"SELECT x.src AS a, y.src AS b, count(*) AS n FROM ({S.SPARSE}) x JOIN ({S.SPARSE}) y ON x.dst = y.dst AND x.src < y.src GROUP BY ALL")


def _jaccard(s: SparkSession, d: str) -> DataFrame:
    e = _edges(s, d)
    deg = e.groupBy("src").agg(F.count(F.lit(1)).alias("k"))
    c = e.select(F.col("src").alias("a"), "dst").join(e.select(F.col("src").alias("b"), "dst"), "dst").where("a < b").groupBy("a", "b").agg(F.count(F.lit(1)).alias("m"))
    return c.join(deg.toDF("a", "ka"), "a").join(deg.toDF("b", "kb"), "b").select("a", "b", F.round(F.col("m") / (F.col("ka") + F.col("kb") - F.col("m")), 6).alias("j"))


q("jaccard_pairs", _jaccard, f"WITH g AS (SELECT src, count(*) AS k FROM {E} GROUP BY src), c AS (SELECT x.src AS a, y.src AS b, count(*) AS m FROM ({S.SPARSE}) x JOIN ({S.SPARSE}) y ON x.dst = y.dst AND x.src < y.src GROUP BY ALL) SELECT a, b, round(m / (p.k + r.k - m), 6) AS j FROM c JOIN g p ON p.src = a JOIN g r ON r.src = b")
q("degree_one_prune", lambda s, d: (e := graphs.sparse(s, d).arcs().distinct()).join(e.groupBy("src").count().where("count = 1").select(F.col("src").alias("dst")), "dst", "left_anti").join(e.groupBy("src").count().where("count = 1").select("src"), "src", "left_anti").select("src", "dst"), f"WITH a AS ({_TE}), one AS (SELECT u FROM a GROUP BY u HAVING count(*) = 1) SELECT u AS src, v AS dst FROM a WHERE u NOT IN (SELECT u FROM one) AND v NOT IN (SELECT u FROM one)")


def _label_matrix(s: SparkSession, d: str) -> DataFrame:
    g = graphs.kb(s, d)
    return g.edges.join(g.nodes.toDF("src", "a"), "src").join(g.nodes.toDF("dst", "b"), "dst").groupBy("a", "b").agg(n_rows())


q("label_adjacency_matrix", _label_matrix, f"WITH v AS ({S.KB_NODES}) SELECT x.label AS a, y.label AS b, count(*) AS n FROM ({S.KB}) e JOIN v x ON x.id = e.src JOIN v y ON y.id = e.dst GROUP BY ALL")

# Windows.


def _U():
    return Window.partitionBy("user_id").orderBy("ts", "event_id")


def _win(col, name: str = "x"):
    return lambda s, d: table(s, d, "events").select("event_id", col().alias(name))


def _wsql(expr: str, frame: str = "") -> str:
    return f"SELECT event_id, {expr} OVER (PARTITION BY user_id ORDER BY ts, event_id{frame}) AS x FROM events"


q("win_row_number", _win(lambda: F.row_number().over(_U())), _wsql("row_number()"))
q("win_rank", lambda s, d: table(s, d, "orders").select("o_orderkey", F.rank().over(Window.partitionBy("o_custkey").orderBy("o_orderpriority")).alias("x")), "SELECT o_orderkey, rank() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority) AS x FROM orders")
q("win_dense_rank", lambda s, d: table(s, d, "orders").select("o_orderkey", F.dense_rank().over(Window.partitionBy("o_custkey").orderBy("o_orderpriority")).alias("x")), "SELECT o_orderkey, dense_rank() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority) AS x FROM orders")
q("win_percent_rank", _win(lambda: F.round(F.percent_rank().over(_U()), 6)), "SELECT event_id, round(percent_rank() OVER (PARTITION BY user_id ORDER BY ts, event_id), 6) AS x FROM events")
q("win_ntile", _win(lambda: F.ntile(4).over(_U())), _wsql("ntile(4)"))


def _SECX():
    return F.unix_timestamp(F.col("ts").cast("timestamp"))


q("win_lag_gap", _win(lambda: _SECX() - F.lag(_SECX()).over(_U())), "SELECT event_id, floor(epoch(ts))::BIGINT - lag(floor(epoch(ts))::BIGINT) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS x FROM events")
q("win_lead_edge", lambda s, d: table(s, d, "events").select("event_id", F.lead("event_id").over(_U()).alias("x")).where("x is not null"), f"SELECT * FROM ({_wsql('lead(event_id)')}) WHERE x IS NOT NULL")
q("win_first_last", lambda s, d: table(s, d, "events").select("event_id", F.first("event_id").over(_U().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)).alias("a"), F.last("event_id").over(_U().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)).alias("b")), "SELECT event_id, first_value(event_id) OVER w AS a, last_value(event_id) OVER w AS b FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")
q("win_nth_value", _win(lambda: F.nth_value("event_id", 2).over(_U().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing))), _wsql("nth_value(event_id, 2)", " ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING"))
q("win_rows_frame", _win(lambda: F.sum("event_id").over(_U().rowsBetween(-2, 0))), "SELECT event_id, sum(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW)::BIGINT AS x FROM events")
q("win_range_frame", _win(lambda: F.count(F.lit(1)).over(Window.partitionBy("user_id").orderBy(_SECX()).rangeBetween(-3600, 3600))), "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY floor(epoch(ts))::BIGINT RANGE BETWEEN 3600 PRECEDING AND 3600 FOLLOWING) AS x FROM events")
q("win_cumulative", _win(lambda: F.sum("event_id").over(_U().rowsBetween(Window.unboundedPreceding, 0))), "SELECT event_id, sum(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING)::BIGINT AS x FROM events")


def _sessions(s: SparkSession, d: str) -> DataFrame:
    e = table(s, d, "events").select("event_id", "user_id", "ts", _SECX().alias("sec"))
    e = e.withColumn("new", F.coalesce((F.col("sec") - F.lag("sec").over(_U()) > 6 * 3600).cast("int"), F.lit(0)))
    return e.select("event_id", F.sum("new").over(_U().rowsBetween(Window.unboundedPreceding, 0)).alias("session"))


q("win_sessionize", _sessions, f"SELECT event_id, sum(new) OVER (PARTITION BY user_id ORDER BY sec, event_id ROWS UNBOUNDED PRECEDING)::BIGINT AS session FROM (SELECT *, coalesce((sec - lag(sec) OVER (PARTITION BY user_id ORDER BY sec, event_id) > 21600)::INTEGER, 0) AS new FROM ({_ES}))")
q("win_topk_per_group", lambda s, d: graphs.trade(s, d).edges.withColumn("r", F.row_number().over(Window.partitionBy("src").orderBy("weight", "dst"))).where("r <= 3").select("src", "dst", "r"), f"SELECT src, dst, r FROM (SELECT *, row_number() OVER (PARTITION BY src ORDER BY weight, dst) AS r FROM ({S.TRADE})) WHERE r <= 3")

# Sorting and limits.
q("sort_multi_nulls", lambda s, d: table(s, d, "part").select("p_partkey", F.when(F.col("p_size") > 3, F.col("p_size")).alias("z")).orderBy(F.col("z").asc_nulls_last(), "p_partkey").limit(50), "SELECT p_partkey, CASE WHEN p_size > 3 THEN p_size END AS z FROM part ORDER BY z ASC NULLS LAST, p_partkey LIMIT 50")
q("limit_top_degree", lambda s, d: _edges(s, d).groupBy("dst").agg(n_rows()).orderBy(F.col("n").desc(), "dst").limit(10), f"SELECT dst, count(*) AS n FROM {E} GROUP BY dst ORDER BY n DESC, dst LIMIT 10")
q("topk_closest", lambda s, d: graphs.trade(s, d).edges.orderBy("weight", "src", "dst").limit(20), f"SELECT * FROM ({S.TRADE}) ORDER BY weight, src, dst LIMIT 20")
q("offset_page", lambda s, d: table(s, d, "customer").orderBy("c_custkey").offset(20).limit(10).select("c_custkey"), "SELECT c_custkey FROM customer ORDER BY c_custkey OFFSET 20 LIMIT 10")
REG.add("sort_within_partitions", lambda s, d: graphs.trade(s, d).edges.repartition(8, "src").sortWithinPartitions("src", "dst"))

# Set operations.
_A, _B = "SELECT l_partkey AS k FROM lineitem WHERE l_quantity < 5", "SELECT l_partkey AS k FROM lineitem WHERE l_discount > 0.08"


def _sets(op):
    def go(s: SparkSession, d: str) -> DataFrame:
        x = table(s, d, "lineitem")
        return op(x.where("l_quantity < 5").select(F.col("l_partkey").alias("k")), x.where("l_discount > 0.08").select(F.col("l_partkey").alias("k")))

    return go


q("set_union_all", _sets(lambda a, b: a.union(b)), f"{_A} UNION ALL {_B}")
q("set_union_distinct", _sets(lambda a, b: a.union(b).distinct()), f"{_A} UNION {_B}")
q("set_intersect", _sets(lambda a, b: a.intersect(b)), f"{_A} INTERSECT {_B}")
q("set_intersect_all", _sets(lambda a, b: a.intersectAll(b)), f"{_A} INTERSECT ALL {_B}")
q("set_except", _sets(lambda a, b: a.subtract(b)), f"{_A} EXCEPT {_B}")
q("set_except_all", _sets(lambda a, b: a.exceptAll(b)), f"{_A} EXCEPT ALL {_B}")
q("union_by_name_missing", lambda s, d: table(s, d, "nation").select(F.col("n_nationkey").alias("k"), "n_name").unionByName(table(s, d, "region").select(F.col("r_regionkey").alias("k")), allowMissingColumns=True), "SELECT n_nationkey AS k, n_name FROM nation UNION ALL SELECT r_regionkey, NULL FROM region")


# Subqueries run as SQL on temporary views.
def _sql(text: str, *names: str):
    def go(s: SparkSession, d: str) -> DataFrame:
        return s.sql(text, **{x: table(s, d, x) for x in names})

    return go


q("subq_scalar", _sql("SELECT c_custkey FROM {customer} WHERE c_acctbal > (SELECT avg(c_acctbal) FROM {customer})", "customer"), "SELECT c_custkey FROM customer WHERE c_acctbal > (SELECT avg(c_acctbal) FROM customer)")
q("subq_exists", _sql("SELECT c_custkey FROM {customer} WHERE EXISTS (SELECT 1 FROM {orders} WHERE o_custkey = c_custkey AND o_orderstatus = 'P')", "customer", "orders"), "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderstatus = 'P')")
q("subq_not_exists", _sql("SELECT c_custkey FROM {customer} WHERE NOT EXISTS (SELECT 1 FROM {orders} WHERE o_custkey = c_custkey AND o_orderstatus = 'P')", "customer", "orders"), "SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderstatus = 'P')")
q("subq_in", _sql("SELECT p_partkey FROM {part} WHERE p_partkey IN (SELECT l_partkey FROM {lineitem} WHERE l_discount = 0.1)", "part", "lineitem"), "SELECT p_partkey FROM part WHERE p_partkey IN (SELECT l_partkey FROM lineitem WHERE l_discount = 0.1)")
q("subq_correlated_agg", _sql("SELECT o_orderkey FROM {orders} a WHERE o_totalprice > (SELECT avg(b.o_totalprice) FROM {orders} b WHERE b.o_custkey = a.o_custkey)", "orders"), "SELECT o_orderkey FROM orders a WHERE o_totalprice > (SELECT avg(b.o_totalprice) FROM orders b WHERE b.o_custkey = a.o_custkey)")
_HOPS = "WITH RECURSIVE r(v, k) AS (SELECT n_regionkey, 0 FROM {n} WHERE n_nationkey = 0 UNION ALL SELECT n_nationkey, k + 1 FROM r JOIN {n} ON n_regionkey = r.v AND n_nationkey <> r.v WHERE k < 3) SELECT v, min(k) AS hops FROM r GROUP BY v"
q("cte_recursive_bfs", _sql(_HOPS.replace("{n}", "{nation}"), "nation"), _HOPS.replace("{n}", "nation"))

# Functions.
q("str_url_parts", lambda s, d: table(s, d, "pages").select("page_id", F.regexp_extract("url", "^([a-z]+)://", 1).alias("scheme"), F.regexp_extract("url", "://([^/?#]*)", 1).alias("host")), "SELECT page_id, regexp_extract(url, '^([a-z]+)://', 1) AS scheme, regexp_extract(url, '://([^/?#]*)', 1) AS host FROM pages")
q("str_split_lines", lambda s, d: table(s, d, "documents").select("doc_id", F.size(F.split("text", "\n")).alias("n")), "SELECT doc_id, len(string_split(text, chr(10)))::INTEGER AS n FROM documents")
q("str_normalise", lambda s, d: table(s, d, "documents").select("doc_id", F.md5(F.trim(F.lower(F.regexp_replace("text", "[0-9]+", "#")))).alias("h")), "SELECT doc_id, md5(trim(lower(regexp_replace(text, '[0-9]+', '#', 'g')), ' ')) AS h FROM documents")
q("str_regexp_hrefs", lambda s, d: graphs.page_links(s, d).groupBy("page_id").agg(n_rows()), f"SELECT page_id, count(*) AS n FROM ({S.LINKS}) GROUP BY page_id")
q("date_trunc_day", lambda s, d: table(s, d, "events").groupBy(F.to_date("ts").cast("string").alias("day")).agg(n_rows()), "SELECT ts::DATE::VARCHAR AS day, count(*) AS n FROM events GROUP BY 1")
q("date_diff_seconds", lambda s, d: table(s, d, "events").groupBy("user_id").agg((F.max(_SECX()) - F.min(_SECX())).alias("span")), f"SELECT user_id, max(sec) - min(sec) AS span FROM ({_ES}) GROUP BY user_id")
q("date_parts", lambda s, d: table(s, d, "orders").groupBy(F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m")).agg(n_rows()), "SELECT year(o_orderdate)::INTEGER AS y, month(o_orderdate)::INTEGER AS m, count(*) AS n FROM orders GROUP BY ALL")
q("interval_add", lambda s, d: table(s, d, "orders").select("o_orderkey", F.to_date(F.col("o_orderdate") + F.expr("interval 30 days")).cast("string").alias("due")), "SELECT o_orderkey, (o_orderdate + INTERVAL 30 DAY)::DATE::VARCHAR AS due FROM orders")
q("math_round_mod", lambda s, d: table(s, d, "lineitem").select((F.round(F.col("l_extendedprice") * 100).cast("long") % 97).alias("r")).groupBy("r").agg(n_rows()), "SELECT round(l_extendedprice * 100)::BIGINT % 97 AS r, count(*) AS n FROM lineitem GROUP BY 1")
q("math_logs", lambda s, d: table(s, d, "orders").select("o_orderkey", F.round(F.log2("o_totalprice"), 6).alias("l")), "SELECT o_orderkey, round(log2(o_totalprice), 6) AS l FROM orders")
q("math_bitwise", lambda s, d: table(s, d, "orders").select("o_orderkey", F.col("o_orderkey").bitwiseAND(255).alias("a"), F.col("o_orderkey").bitwiseXOR(F.col("o_custkey")).alias("x")), "SELECT o_orderkey, o_orderkey & 255 AS a, xor(o_orderkey, o_custkey) AS x FROM orders")


def _adj(s: SparkSession, d: str) -> DataFrame:
    return _edges(s, d).groupBy("src").agg(F.array_sort(F.collect_list(F.col("dst") % 1000)).alias("a"))


_ADJ = f"SELECT src, list_sort(list(dst % 1000)) AS a FROM {E} GROUP BY src"
q("array_explode_edges", lambda s, d: _adj(s, d).select("src", F.explode("a").alias("x")), f"SELECT src, unnest(a) AS x FROM ({_ADJ})")
q("array_transform", lambda s, d: _adj(s, d).select("src", F.concat_ws(",", F.transform("a", lambda x: (x * 2).cast("string"))).alias("x")), f"SELECT src, array_to_string(list_transform(a, lambda x: (x * 2)::VARCHAR), ',') AS x FROM ({_ADJ})")
q("array_filter", lambda s, d: _adj(s, d).select("src", F.size(F.filter("a", lambda x: x > 500)).alias("n")), f"SELECT src, len(list_filter(a, lambda x: x > 500))::INTEGER AS n FROM ({_ADJ})")
q("array_aggregate_dot", lambda s, d: _adj(s, d).select("src", F.aggregate(F.zip_with("a", "a", lambda x, y: x * y), F.lit(0).cast("long"), lambda z, x: z + x).alias("dot")), f"SELECT src, list_sum(list_transform(a, lambda x: x * x))::BIGINT AS dot FROM ({_ADJ})")
q("array_sort_distinct", lambda s, d: _adj(s, d).select("src", F.size(F.array_distinct("a")).alias("n")), f"SELECT src, len(list_distinct(a))::INTEGER AS n FROM ({_ADJ})")
q("array_overlap", lambda s, d: _adj(s, d).select("src", F.arrays_overlap("a", F.array(*[F.lit(x).cast("long") for x in (1, 2, 3, 500, 501)])).alias("hit")), f"SELECT src, list_has_any(a, [1, 2, 3, 500, 501]) AS hit FROM ({_ADJ})")


def _PROPS():
    return F.from_json("props", "map<string,string>")


q("map_from_entries_props", lambda s, d: table(s, d, "events").select("event_id", _PROPS()["k"].alias("k")), "SELECT event_id, json_extract_string(props, '$.k') AS k FROM events")
q("map_keys_values", lambda s, d: table(s, d, "events").select(F.explode(F.map_keys(_PROPS())).alias("key")).groupBy("key").agg(n_rows()), "SELECT key, count(*) AS n FROM (SELECT unnest(json_keys(props)) AS key FROM events) GROUP BY key")
q("json_props_get", lambda s, d: table(s, d, "events").select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k")), "SELECT event_id, json_extract_string(props, '$.k')::BIGINT AS k FROM events")
q("json_from_to", lambda s, d: table(s, d, "nation").select("n_nationkey", F.to_json(F.struct(F.col("n_name").alias("name"))).alias("j")), "SELECT n_nationkey, json_object('name', n_name)::VARCHAR AS j FROM nation")
q("struct_nested_access", lambda s, d: table(s, d, "nation").select(F.struct(F.col("n_nationkey").alias("k"), F.struct("n_name").alias("in")).alias("s")).select("s.k", "s.in.n_name"), "SELECT n_nationkey AS k, n_name FROM nation")
q("case_coalesce", lambda s, d: table(s, d, "customer").select("c_custkey", F.coalesce(F.when(F.col("c_acctbal") < 0, "debt").when(F.col("c_acctbal") > 5000, "rich"), F.lit("none")).alias("x")), "SELECT c_custkey, coalesce(CASE WHEN c_acctbal < 0 THEN 'debt' WHEN c_acctbal > 5000 THEN 'rich' END, 'none') AS x FROM customer")
q("try_cast_decimal", lambda s, d: table(s, d, "part").select("p_partkey", F.expr("try_cast(substring(p_name, 6, 3) as int)").alias("x")), "SELECT p_partkey, try_cast(substring(p_name, 6, 3) AS INTEGER) AS x FROM part")
REG.add("hash_owner", lambda s, d: table(s, d, "customer").select("c_custkey", F.pmod(F.xxhash64("c_custkey"), F.lit(8)).alias("fid")))


# User-defined functions.
def _cosine(s: SparkSession, d: str) -> DataFrame:
    @F.pandas_udf("double")
    def norm(v: pd.Series) -> pd.Series:
        m = np.stack(v.to_numpy()).astype("float64")
        return pd.Series(np.round((m * m).sum(1), 4))

    return table(s, d, "embeddings").select("vec_id", norm("embedding").alias("x"))


q("udf_pandas_cosine", _cosine, "SELECT vec_id, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE)), 4) AS x FROM embeddings")


def _arrow_norm(s: SparkSession, d: str) -> DataFrame:
    @F.arrow_udf("string")
    def upper(v: pa.Array) -> pa.Array:
        return pc.utf8_upper(v)

    return table(s, d, "part").select("p_partkey", upper("p_name").alias("x"))


q("udf_arrow_normalise", _arrow_norm, "SELECT p_partkey, upper(p_name) AS x FROM part")


def _udaf(s: SparkSession, d: str) -> DataFrame:
    @F.pandas_udf("long")
    def least(v: pd.Series) -> int:
        return int(v.min())

    return graphs.trade(s, d).edges.groupBy("src").agg(least("weight").alias("m"))


q("udaf_grouped_min_merge", _udaf, f"SELECT src, min(weight) AS m FROM ({S.TRADE}) GROUP BY src")


def _udtf(s: SparkSession, d: str) -> DataFrame:
    @F.udtf(returnType="src: bigint, dst: bigint")
    class Neighbours:
        def eval(self, src: int, targets: list):
            for x in targets:
                yield src, x

    s.udtf.register("packed_neighbours", Neighbours)
    a = _edges(s, d).groupBy("src").agg(F.collect_list("dst").alias("targets"))
    return s.sql("SELECT n.src, n.dst FROM {a} x, LATERAL packed_neighbours(x.src, x.targets) n", a=a)


q("udtf_neighbours", _udtf, f"SELECT src, dst FROM {E}")


def _pattern_edges(s: SparkSession, d: str) -> DataFrame:
    """The pattern edges that each customer and supplier must have, by its label."""
    from ..workloads import RING

    out_of = {x: [e for e in RING.edges if RING.labels[e[0]] == x] for x in RING.labels}

    @F.udtf(returnType="u: int, w: int")
    class Edges:
        def eval(self, label: str):
            yield from out_of.get(label, ())

    c = table(s, d, "customer").select(global_id("customer", F.col("c_custkey")).alias("node"), F.concat(F.lit("customer:"), "c_mktsegment").alias("label"))
    v = c.union(table(s, d, "supplier").select(global_id("supplier", F.col("s_suppkey")), F.lit("supplier")))
    return v.lateralJoin(Edges(F.col("label").outer())).select("node", "u", "w")


def _pattern_sql() -> str:
    from ..workloads import RING

    rows = ", ".join(f"('{RING.labels[u]}', {u}, {w})" for u, w in RING.edges)
    nodes = f"SELECT {S.K['customer']} + c_custkey AS node, 'customer:' || c_mktsegment AS label FROM customer UNION ALL SELECT {S.K['supplier']} + s_suppkey, 'supplier' FROM supplier"
    return f"SELECT node, u, w FROM ({nodes}) JOIN (VALUES {rows}) p(label, u, w) USING (label)"


q("udtf_pattern_edges", _pattern_edges, _pattern_sql())


def _arrow_degree(s: SparkSession, d: str) -> DataFrame:
    def count(batches):
        for b in batches:
            c = b.column(0).value_counts()
            yield pa.record_batch([c.field(0), c.field(1)], names=["src", "n"])

    return _edges(s, d).select("src").mapInArrow(count, "src long, n long").groupBy("src").agg(F.sum("n").alias("n"))


q("map_in_arrow_degree", _arrow_degree, f"SELECT src, count(*) AS n FROM {E} GROUP BY src")


def _cogroup(s: SparkSession, d: str) -> DataFrame:
    def both(key, a: pa.Table, b: pa.Table) -> pa.Table:
        return pa.table({"k": [key[0].as_py()], "a": [len(a)], "b": [len(b)]})

    o, c = table(s, d, "orders").select((F.col("o_custkey") % 20).alias("k")), table(s, d, "customer").select((F.col("c_custkey") % 20).alias("k"))
    return o.groupBy("k").cogroup(c.groupBy("k")).applyInArrow(both, "k long, a long, b long")


q("cogroup_apply", _cogroup, "SELECT k, a, b FROM (SELECT o_custkey % 20 AS k, count(*) AS a FROM orders GROUP BY 1) JOIN (SELECT c_custkey % 20 AS k, count(*) AS b FROM customer GROUP BY 1) USING (k)")


def _sql_udf(s: SparkSession, d: str) -> DataFrame:
    s.sql("CREATE OR REPLACE TEMPORARY FUNCTION edge_score(w BIGINT, k INT) RETURNS BIGINT RETURN w * k + 1")
    return s.sql("SELECT src, dst, edge_score(weight, 3) AS score FROM {e}", e=graphs.trade(s, d).edges)


q("sql_udf_edge_score", _sql_udf, f"SELECT src, dst, weight * 3 + 1 AS score FROM ({S.TRADE})")


def _sql_paths(s: SparkSession, d: str) -> DataFrame:
    """Answers of a path query as a view that SQL reads."""
    from .. import fragments, partition
    from ..programs.paths import shortest_paths

    g = graphs.sparse(s, d)
    fg = fragments.build(g, partition.by_range(g, 8), 8)
    shortest_paths(fg, g.edges.agg(F.min("src")).first()[0]).df.createOrReplaceTempView("shortest_paths_answer")
    return s.sql("SELECT count(dist) AS reached, max(dist) AS far FROM shortest_paths_answer")


q("sql_shortest_paths", _sql_paths, f"SELECT count(dist) AS reached, max(dist) AS far FROM ({S.sssp(S.SPARSE, f'SELECT min(src) FROM ({S.SPARSE})')})")
