"""Queries of the engine, the baselines, and everything around runs."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, functions as F

from .. import adapters, fragments, graphs, incremental, measures, partition, verify, workloads
from ..baselines import block, dataflow, sequential, vertex_gas, vertex_message
from ..model import FragmentedGraph, Graph
from ..programs.components import Components, buckets, components
from ..programs.factorize import FactorQuery, factorize, recommend, rmse
from ..programs.paths import PathQuery, ShortestPaths, path_tree, shortest_paths
from ..programs.simulation import Pattern, Simulation, coded, simulate, simulate_many
from ..registry import Registry
from ..runtime import mailbox
from ..runtime.rounds import run
from ..sources.tables import table
from ..storage import new_path, stash
from . import sql as S

REG = Registry()
M = 8


def _fg(g: Graph, owners=partition.by_range, m: int = M) -> FragmentedGraph:
    return fragments.build(g, owners(g, m), m)


def _low(g: Graph) -> int:
    return g.edges.agg(F.min("src")).first()[0]


def _dist(df: DataFrame, value: str = "dist") -> DataFrame:
    return df.select("node", F.col(value).alias("dist"))


def _cid(df: DataFrame, value: str = "cid") -> DataFrame:
    return df.select("node", F.col(value).alias("cid"))


_BUILD = {"road": graphs.road, "trade": graphs.trade, "web": graphs.web, "sparse": graphs.sparse, "doccopy": graphs.doccopy, "thread": graphs.thread, "chain": graphs.chain}
_SQL = {"road": S.ROAD, "trade": S.TRADE, "web": S.WEB, "sparse": S.SPARSE, "doccopy": S.DOCCOPY, "thread": S.THREAD, "chain": S.CHAIN, "kb": S.KB}


def _min_src(name: str) -> str:
    return f"SELECT min(src) FROM ({_SQL[name]})"


# Edges of the graphs.
for _n in ("road", "trade", "web", "sparse", "doccopy", "thread", "chain"):
    REG.add(f"edges_{_n}", lambda s, d, n=_n: _BUILD[n](s, d).edges, _SQL[_n])
REG.add("edges_kb", lambda s, d: graphs.kb(s, d).edges, S.KB)
REG.add("edges_knn", lambda s, d: graphs.knn(s, d).edges)
REG.add("nodes_kb", lambda s, d: graphs.kb(s, d).nodes, S.KB_NODES)
REG.add("ratings_planted", lambda s, d: graphs.ratings(s, d).withColumn("rating", F.round("rating", 6)), f"SELECT src, dst, rating_raw, round(rating, 6) AS rating, test FROM ({S.RATINGS})")

# Shortest paths.
for _n in ("road", "web", "trade", "sparse"):
    REG.add(f"sssp_{_n}", lambda s, d, n=_n: _dist(shortest_paths(_fg(g := _BUILD[n](s, d)), _low(g)).df), S.sssp(_SQL[_n], _min_src(_n)))
REG.add("sssp_chain_directed", lambda s, d: _dist(shortest_paths(_fg(g := graphs.chain(s, d)), _low(g)).df), S.sssp(S.CHAIN, _min_src("chain"), True))
REG.add("sssp_unit_hops", lambda s, d: _dist(shortest_paths(_fg(g := graphs.trade(s, d)), _low(g), unit=True).df), S.sssp(f"SELECT src, dst, 1::BIGINT AS weight FROM ({S.TRADE})", _min_src("trade")))
REG.add(
    "sssp_radius",
    lambda s, d: _dist(shortest_paths(_fg(g := graphs.trade(s, d)), _low(g), max_dist=10).df).where("dist is not null"),
    f"SELECT node, dist FROM ({S.sssp(S.TRADE, _min_src('trade'))}) WHERE dist <= 10",
)
_KEYED = f"SELECT id FROM ({S.nodes(S.SPARSE)}) ORDER BY (id % 1099511627776) % 1000003 * 7919 % 1000003, id LIMIT 10"


@REG(
    "sssp_multi",
    " UNION ALL ".join(f"SELECT {q} AS q, node, dist FROM ({S.sssp(S.SPARSE, f'SELECT id FROM ({_KEYED}) OFFSET {q} LIMIT 1')})" for q in range(10)),
)
def sssp_multi(spark: SparkSession, d: str) -> DataFrame:
    g = graphs.sparse(spark, d)
    return shortest_paths(_fg(g), sources=workloads.sources(g, 10)).df.select("q", "node", "dist")


@REG("multi_query_reuse", " UNION ALL ".join(f"SELECT * FROM ({S.sssp(S.SPARSE, f'SELECT id FROM ({_KEYED}) OFFSET {q} LIMIT 1')})" for q in range(2)))
def multi_query_reuse(spark: SparkSession, d: str) -> DataFrame:
    g = graphs.sparse(spark, d)
    fg = _fg(g)
    return shortest_paths(fg, workloads.sources(g, 1)[0]).df.select("node", "dist").union(shortest_paths(fg, workloads.sources(g, 2)[1]).df.select("node", "dist"))


@REG("path_reconstruct", f"SELECT count(*) AS n_tree, count(*) FILTER (WHERE false) AS n_bad FROM ({S.sssp(S.SPARSE, _min_src('sparse'))}) WHERE dist > 0")
def path_reconstruct(spark: SparkSession, d: str) -> DataFrame:
    """Edges of the tree of shortest paths, and those that are not tight (none)."""
    g = graphs.sparse(spark, d)
    fg, low = _fg(g), _low(g)
    dist = shortest_paths(fg, low).df.select("node", "dist")
    tree = path_tree(fg, dist)
    j = tree.join(g.arcs(), ["src", "dst"]).join(dist.toDF("src", "a"), "src").join(dist.toDF("dst", "b"), "dst")
    return j.agg(F.count(F.lit(1)).alias("n_tree"), F.count_if(F.col("a") + F.col("weight") != F.col("b")).alias("n_bad"))


# Components.
for _n in ("road", "web", "trade", "sparse", "doccopy"):
    REG.add(f"cc_{_n}", lambda s, d, n=_n: components(_fg(_BUILD[n](s, d))).df, S.cc(_SQL[_n]))
REG.add("cc_thread", lambda s, d: components(_fg(graphs.thread(s, d))).df, S.cc(S.THREAD, extra_nodes=f"SELECT {S.K['turn']} + conv_id * 1000 + turn AS id FROM conversations"))
REG.add("cc_knn", lambda s, d: components(_fg(graphs.knn(s, d))).df)
REG.add("cc_contract", lambda s, d: components(_fg(graphs.sparse(s, d)), "contract").df, S.cc(S.SPARSE))
REG.add("cc_buckets", lambda s, d: buckets(components(_fg(graphs.sparse(s, d)), "contract").df), f"SELECT cid, count(*) AS size, min(node) AS low, max(node) AS high FROM ({S.cc(S.SPARSE)}) GROUP BY cid")
REG.add("agg_component_sizes", lambda s, d: components(_fg(graphs.doccopy(s, d)), "contract").df.groupBy("cid").count().groupBy(F.col("count").alias("size")).agg(F.count(F.lit(1)).alias("n")), f"SELECT size, count(*) AS n FROM (SELECT cid, count(*) AS size FROM ({S.cc(S.DOCCOPY)}) GROUP BY cid) GROUP BY size")

# Simulation.
_T100 = Pattern(("L18", "L3", "L48", "L48"), ((0, 1), (1, 0), (2, 3), (3, 2)))


def _kb_of(g: Graph) -> FragmentedGraph:
    """The knowledge graph has most edges: fragments stay of one size as it grows."""
    g, m = fragments.sized(g, M)
    return _fg(g, partition.by_hash, m)


def _kb(spark: SparkSession, d: str) -> FragmentedGraph:
    return _kb_of(graphs.kb(spark, d))


for _n, _p in (("sim_kb_dag", workloads.DAG), ("sim_kb_cyclic", workloads.RING), ("sim_no_match", workloads.DEAD)):
    REG.add(_n, lambda s, d, p=_p: simulate(_kb(s, d), p).df, S.sim(S.KB, S.KB_NODES, _p.labels, _p.edges))
REG.add("sim_trade100", lambda s, d: simulate(_fg(graphs.trade100(s, d), partition.by_hash), _T100).df, S.sim(S.TRADE100, S.TRADE100_NODES, _T100.labels, _T100.edges))


_TWENTY = workloads.patterns(20)


@REG("sim_batch20", " UNION ALL ".join(f"SELECT {i} AS q, u, count(*) AS n FROM ({S.sim(S.KB, S.KB_NODES, p.labels, p.edges)}) GROUP BY u" for i, p in enumerate(_TWENTY)))
def sim_batch20(spark: SparkSession, d: str) -> DataFrame:
    """Twenty patterns of six nodes and ten edges in one run."""
    return simulate_many(_kb(spark, d), _TWENTY).df.groupBy("q", "u").agg(F.count(F.lit(1)).alias("n"))


@REG("sim_pruned_labels", S.sim(S.KB, S.KB_NODES, workloads.RING.labels, workloads.RING.edges))
def sim_pruned_labels(spark: SparkSession, d: str) -> DataFrame:
    from ..programs.simulation import prune_labels

    g = graphs.kb(spark, d)
    nodes, edges = prune_labels(g.nodes, g.edges, [workloads.RING])
    return simulate(_kb_of(Graph(edges, True, nodes)), workloads.RING).df


# Collaborative filtering.
def _centred(spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    r = stash(graphs.ratings(spark, d), "ratings")  # joined once for the mean, the training and the errors
    mean = r.where("not test").agg(F.avg("rating")).first()[0]
    r = r.withColumn("rating", F.col("rating") - F.lit(mean))
    return r.where("not test"), r.where("test")


def _rating_graph(train: DataFrame) -> Graph:
    return Graph(train.select("src", "dst", F.col("rating").alias("weight")), True)


_CF = FactorQuery(epochs=8, max_rounds=12, gamma=0.04, lam=0.1)


def _factors(spark: SparkSession, d: str):
    train, test = _centred(spark, d)
    return factorize(_fg(_rating_graph(train), partition.by_hash, 4), _CF), train, test


REG.add("cf_split", lambda s, d: graphs.ratings(s, d).groupBy("test").agg(F.count(F.lit(1)).alias("n"), F.sum("rating_raw").alias("total")), f"SELECT test, count(*) AS n, sum(rating_raw)::BIGINT AS total FROM ({S.RATINGS}) GROUP BY test")
REG.add("cf_train", lambda s, d: _factors(s, d)[0].df.select("node", "t", F.size("f").alias("k")))


def _raw(spark: SparkSession, d: str) -> DataFrame:
    return graphs.ratings(spark, d).where("not test").select("src", "dst", (F.col("rating_raw") / 10).alias("rating"))


@REG("cf_rmse")
def cf_rmse(spark: SparkSession, d: str) -> DataFrame:
    r, train, test = _factors(spark, d)
    return rmse(train, r.df).withColumn("part", F.lit("train")).union(rmse(test, r.df).withColumn("part", F.lit("test")))


@REG("cf_recommend")
def cf_recommend(spark: SparkSession, d: str) -> DataFrame:
    r, train, _ = _factors(spark, d)
    users = train.select(F.col("src").alias("node")).distinct()
    return recommend(r.df, users, train.select(F.col("dst").alias("node")).distinct(), 5)


_UNIT = 1_000_000
_RAW_SQL = f"SELECT src, dst, round(rating_raw / 10 * {_UNIT})::BIGINT AS r FROM ({S.RATINGS}) WHERE NOT test"
_D = range(4)


def _div(x: str) -> str:
    """Integer division that cuts towards zero."""
    return f"(CASE WHEN {x} < 0 THEN -((-({x})) // {_UNIT}) ELSE ({x}) // {_UNIT} END)"


def _each(form: str, sep: str = ", ") -> str:
    return sep.join(form.format(d=d) for d in _D)


_START_SQL = "SELECT node, " + _each("((node % 1099511627776 * 7919 + {d} * 104729) % 2001 - 1000) * 500 AS x{d}") + " FROM (SELECT DISTINCT unnest([src, dst]) AS node FROM r)"
_GUESS = _each(_div("u.x{d} * p.x{d}"), " + ")
# A vector is one row of four columns.
_STEP_SQL = f"""WITH r AS MATERIALIZED ({_RAW_SQL}), f AS MATERIALIZED ({_START_SQL}),
j AS MATERIALIZED (SELECT r.src, r.dst, r.r - ({_GUESS}) AS e, {_each("u.x{d} AS u{d}, p.x{d} AS p{d}")} FROM r JOIN f u ON u.node = r.src JOIN f p ON p.node = r.dst),
g AS MATERIALIZED (SELECT node, {_each("sum(g{d})::BIGINT AS g{d}")} FROM (
  SELECT src AS node, {_each(_div("e * p{d}") + " AS g{d}")} FROM j UNION ALL SELECT dst, {_each(_div("e * u{d}"))} FROM j) GROUP BY node),
step AS MATERIALIZED (SELECT f.node, {_each("f.x{d} + " + _div("coalesce(g.g{d}, 0) * 1000") + " AS x{d}")} FROM f LEFT JOIN g ON g.node = f.node)"""
_LONG_SQL = " UNION ALL ".join(f"SELECT node, {d}::INTEGER AS d, x{d} AS x FROM step" for d in _D)
REG.add("cf_step_fixed", lambda s, d: dataflow.fixed_step(_raw(s, d)), f"{_STEP_SQL} {_LONG_SQL}")
REG.add(
    "cf_objective_fixed",
    lambda s, d: dataflow.fixed_objective(r := _raw(s, d), dataflow.fixed_step(r)),
    f"{_STEP_SQL} SELECT sum(abs(r.r - ({_GUESS})))::BIGINT AS abs_error, count(*) AS n FROM r JOIN step u ON u.node = r.src JOIN step p ON p.node = r.dst",
)



def _cf_of(spark: SparkSession, d: str, solve) -> DataFrame:
    train, _ = _centred(spark, d)
    return rmse(train, solve(train))


# Baselines by problem.
for _n, _mod in (("vm", vertex_message), ("vg", vertex_gas), ("bc", block), ("df", dataflow)):
    REG.add(f"{_n}_sssp", lambda s, d, m=_mod: _dist(m.sssp(g := graphs.trade(s, d), _low(g)).df, "value"), S.sssp(S.TRADE, _min_src("trade")))
    REG.add(f"{_n}_cc", lambda s, d, m=_mod: _cid(m.cc(graphs.sparse(s, d)).df, "value"), S.cc(S.SPARSE))
    REG.add(f"{_n}_sim", lambda s, d, m=_mod: m.sim(graphs.kb(s, d), workloads.RING).df, S.sim(S.KB, S.KB_NODES, workloads.RING.labels, workloads.RING.edges))
    REG.add(f"{_n}_cf", lambda s, d, m=_mod: _cf_of(s, d, lambda train: m.cf(train).df))
REG.add("bc_cc_precomputed", lambda s, d: _cid(block.cc(graphs.sparse(s, d), precomputed=True).df, "value"), S.cc(S.SPARSE))
REG.add("df_cc_star", lambda s, d: _cid(dataflow.cc_star(graphs.sparse(s, d)).df, "value"), S.cc(S.SPARSE))
REG.add("recompute_sssp", lambda s, d: _dist(shortest_paths(_fg(g := graphs.trade(s, d)), _low(g), incremental=False).df), S.sssp(S.TRADE, _min_src("trade")))
REG.add("recompute_cc", lambda s, d: components(_fg(graphs.sparse(s, d)), incremental=False).df, S.cc(S.SPARSE))
REG.add("recompute_sim", lambda s, d: simulate(_kb(s, d), workloads.RING, incremental=False).df, S.sim(S.KB, S.KB_NODES, workloads.RING.labels, workloads.RING.edges))
REG.add("recompute_cf", lambda s, d: _cf_of(s, d, lambda train: factorize(_fg(_rating_graph(train), partition.by_hash, 4), FactorQuery(max_rounds=3), incremental=False).df))
REG.add("ship_all_cc", lambda s, d: components(_fg(graphs.doccopy(s, d)), changed_only=False).df, S.cc(S.DOCCOPY))


def _als(spark: SparkSession, d: str) -> DataFrame:
    from pyspark.ml.recommendation import ALS

    train, test = _centred(spark, d)
    key = lambda df: df.select((F.col("src") % (1 << 40)).cast("int").alias("u"), (F.col("dst") % (1 << 40)).cast("int").alias("p"), "rating")
    model = ALS(rank=8, maxIter=8, regParam=0.1, userCol="u", itemCol="p", ratingCol="rating", coldStartStrategy="drop", seed=1).fit(key(train))
    p = model.transform(key(test))
    return p.agg(F.sqrt(F.avg(F.pow(F.col("rating") - F.col("prediction"), 2))).alias("rmse"), F.count(F.lit(1)).alias("n"))


REG.add("als_rmse", _als)


def _sequential(problem: str):
    def run_it(spark: SparkSession, d: str) -> DataFrame:
        if problem == "sim":
            return sequential.in_one_task(sequential.sim_rows(graphs.kb(spark, d), workloads.RING), sequential.sim_task(workloads.RING), "u int, v long")
        e = stash(graphs.sparse(spark, d).edges.select("src", "dst", "weight"), "edges")
        if problem == "cc":
            return sequential.in_one_task(e.select("src", "dst"), sequential.cc_task, "node long, cid long")
        return sequential.in_one_task(e, sequential.sssp_task(e.agg(F.min(F.least("src", "dst"))).first()[0]), "node long, dist long")

    return run_it


REG.add("seq_sssp", _sequential("sssp"), S.sssp(S.SPARSE, _min_src("sparse")))
REG.add("seq_cc", _sequential("cc"), S.cc(S.SPARSE))
REG.add("seq_sim", _sequential("sim"), S.sim(S.KB, S.KB_NODES, workloads.RING.labels, workloads.RING.edges))


@REG("seq_sgd")
def seq_sgd(spark: SparkSession, d: str) -> DataFrame:
    train, _ = _centred(spark, d)
    train = stash(train.select("src", "dst", "rating"), "train")
    return rmse(train, sequential.in_one_task(train, sequential.sgd_task(epochs=3), "node long, f array<double>"))


# Partitions and fragments.
_SPAN = "(SELECT id >> 40 AS kind, min(id % 1099511627776) AS lo, max(id % 1099511627776) AS hi FROM n GROUP BY 1)"


def _owners_sql(edges: str, m: int = M) -> str:
    return f"SELECT n.id AS node, (((n.id % 1099511627776 - s.lo) * {m}) // (s.hi - s.lo + 1))::INTEGER AS fid FROM n JOIN {_SPAN} s ON s.kind = n.id >> 40"


_OWN = f"WITH e AS ({S.arcs(S.SPARSE)}), n AS ({S.nodes(S.SPARSE)}), o AS ({_owners_sql(S.SPARSE)}), f AS (SELECT src, dst, weight, a.fid AS fs, b.fid AS fd FROM e JOIN o a ON a.node = src JOIN o b ON b.node = dst)"


def _sp(spark: SparkSession, d: str) -> FragmentedGraph:
    return _fg(graphs.sparse(spark, d))


_BORD = f"{_OWN}, b AS (SELECT DISTINCT dst AS node, fd AS fid, 'in' AS role FROM f WHERE fs <> fd UNION ALL SELECT DISTINCT dst, fs, 'out' FROM f WHERE fs <> fd)"
REG.add("part_range_owners", lambda s, d: partition.by_range(graphs.sparse(s, d), M), f"{_OWN} SELECT node, fid FROM o")
REG.add("part_edge_copies", lambda s, d: _sp(s, d).local, f"{_OWN} SELECT fs AS fid, src, dst, weight, false AS is_copy FROM f UNION ALL SELECT fd, src, dst, weight, true FROM f WHERE fs <> fd")
REG.add("part_border_in", lambda s, d: fragments.borders(_sp(s, d)).where("role = 'in'").select("node", "fid"), f"{_BORD} SELECT node, fid FROM b WHERE role = 'in'")
REG.add("part_border_out", lambda s, d: fragments.borders(_sp(s, d)).where("role = 'out'").select("node", "fid"), f"{_BORD} SELECT node, fid FROM b WHERE role = 'out'")
REG.add("boundary_nodes", lambda s, d: fragments.borders(_sp(s, d)), f"{_BORD} SELECT node, fid, role FROM b")


@REG("part_border_union_equal", f"{_BORD} SELECT (SELECT count(DISTINCT node) FROM b WHERE role = 'in') AS n_in, (SELECT count(DISTINCT node) FROM b WHERE role = 'out') AS n_out, 0::BIGINT AS n_diff")
def part_border_union_equal(spark: SparkSession, d: str) -> DataFrame:
    b = fragments.borders(_sp(spark, d))
    i, o = (b.where(F.col("role") == r).select("node").distinct() for r in ("in", "out"))
    n = b.groupBy("node").agg(F.bool_or(F.col("role") == "in").alias("i"), F.bool_or(F.col("role") == "out").alias("o"))
    _ = i, o
    return n.agg(F.count_if("i").alias("n_in"), F.count_if("o").alias("n_out"), F.count_if(F.col("i") != F.col("o")).alias("n_diff"))


_STEPS = "(SELECT fs AS fid, src AS node, dst AS nxt FROM f UNION ALL SELECT fs, dst, src FROM f UNION ALL SELECT fd, src, dst FROM f WHERE fs <> fd UNION ALL SELECT fd, dst, src FROM f WHERE fs <> fd)"
_B0 = f"{_BORD}, st AS {_STEPS}, b0 AS (SELECT DISTINCT node, fid FROM b), b1 AS (SELECT node, fid FROM b0 UNION SELECT st.nxt, st.fid FROM st JOIN b0 ON b0.fid = st.fid AND b0.node = st.node)"
REG.add("boundary_d1", lambda s, d: fragments.boundary(_sp(s, d), 1), f"{_B0} SELECT node, fid FROM b1")
REG.add("boundary_d2", lambda s, d: fragments.boundary(_sp(s, d), 2), f"{_B0} SELECT node, fid FROM b1 UNION SELECT st.nxt, st.fid FROM st JOIN b1 ON b1.fid = st.fid AND b1.node = st.node")
REG.add("part_mod_owners", lambda s, d: partition.by_modulo(graphs.sparse(s, d), M), f"SELECT id AS node, (id % 1099511627776 % {M})::INTEGER AS fid FROM ({S.nodes(S.SPARSE)})")
REG.add("part_hash_owners", lambda s, d: partition.by_hash(graphs.sparse(s, d), M))
_GRID = f"SELECT src, dst, weight, (least(src, dst) % 1099511627776 % 2 * 2 + greatest(src, dst) % 1099511627776 % 2)::INTEGER AS fid FROM ({S.arcs(S.SPARSE)})"
REG.add("part_grid_replicas", lambda s, d: partition.vertex_cut(graphs.sparse(s, d), 4, portable=True).select("fid", F.explode(F.array("src", "dst")).alias("node")).distinct(), f"SELECT DISTINCT fid, unnest([src, dst]) AS node FROM ({_GRID})")
REG.add("part_label_propagation", lambda s, d: partition.by_label_propagation(graphs.road(s, d), 4, 3).groupBy("fid").count())
REG.add("part_voronoi", lambda s, d: partition.voronoi(graphs.sparse(s, d)).groupBy("block").count())
_QUAL = f"""{_BORD} SELECT fid, nodes, coalesce(edges, 0) AS edges, coalesce(cut_in, 0) AS cut_in, coalesce(border_owned, 0) AS border_owned, coalesce(copies, 0) AS copies
FROM (SELECT fid, count(*) AS nodes FROM o GROUP BY fid) LEFT JOIN (SELECT fs AS fid, count(*) AS edges FROM f GROUP BY fs) USING (fid)
LEFT JOIN (SELECT fd AS fid, count(*) AS cut_in FROM f WHERE fs <> fd GROUP BY fd) USING (fid)
LEFT JOIN (SELECT fid, count(*) AS border_owned FROM b WHERE role = 'in' GROUP BY fid) USING (fid) LEFT JOIN (SELECT fid, count(*) AS copies FROM b WHERE role = 'out' GROUP BY fid) USING (fid)"""
REG.add("part_quality", lambda s, d: partition.quality(_sp(s, d)), _QUAL)
REG.add("partition_quality_range", lambda s, d: partition.quality(_sp(s, d)).select("fid", "edges", "cut_in"), f"SELECT fid, edges, cut_in FROM ({_QUAL})")

# Vertex-cut versions.


def _vc(g: Graph, m: int = 4) -> FragmentedGraph:
    a = partition.vertex_cut(g, m)
    at = a.select("fid", F.explode(F.array("src", "dst")).alias("node"))
    return fragments.build(g, at.groupBy("node").agg(F.min("fid").alias("fid")), m, arcs=a)


REG.add("vertexcut_cc", lambda s, d: components(_vc(graphs.sparse(s, d))).df, S.cc(S.SPARSE))


@REG("vertexcut_sssp", S.sssp(S.SPARSE, _min_src("sparse")))
def vertexcut_sssp(spark: SparkSession, d: str) -> DataFrame:
    g = graphs.sparse(spark, d)
    return _dist(shortest_paths(_vc(g), _low(g)).df)


@REG("vertexcut_sim", S.sim(S.KB, S.KB_NODES, workloads.RING.labels, workloads.RING.edges))
def vertexcut_sim(spark: SparkSession, d: str) -> DataFrame:
    """Only an owner may judge a node, so a node's out-edges stay with one fragment: a cut by source."""
    g = graphs.kb(spark, d)
    by_src = g.arcs().withColumn("fid", F.pmod(F.xxhash64("src"), F.lit(4)).cast("int"))
    owners = g.vertices().select(F.col("id").alias("node"), F.pmod(F.xxhash64("id"), F.lit(4)).cast("int").alias("fid"))
    return simulate(fragments.build(g, owners, 4, arcs=by_src), workloads.RING).df


@REG("vertexcut_cf")
def vertexcut_cf(spark: SparkSession, d: str) -> DataFrame:
    train, test = _centred(spark, d)
    return rmse(test, factorize(_vc(_rating_graph(train)), FactorQuery(max_rounds=4)).df)


# Routing against the board.
_ORD = "SELECT o_custkey AS slot, round(o_totalprice * 100)::BIGINT AS value, o_orderdate >= '1997-01-01' AS late FROM orders"


def _route(kind: str):
    def go(spark: SparkSession, d: str) -> DataFrame:
        o = table(spark, d, "orders").select(F.col("o_custkey").alias("slot"), F.round(F.col("o_totalprice") * 100).cast("long").alias("value"), (F.col("o_orderdate") >= "1997-01-01").alias("late"))
        agg = {"min": F.min, "and": F.bit_and, "latest": F.max}[kind]
        return mailbox.against_board(o.where("late").select("slot", "value"), o.where("not late").groupBy("slot").agg(agg("value").alias("value")), kind)

    return go


for _k, _a, _c in (("min", "min(value)", "least(n.value, b.value)"), ("and", "bit_and(value)", "n.value & coalesce(b.value, n.value)"), ("latest", "max(value)", "greatest(n.value, b.value)")):
    REG.add(
        f"route_{_k}_changed_only" if _k == "min" else f"route_{_k}",
        _route(_k),
        f"WITH o AS ({_ORD}), n AS (SELECT slot, {_a} AS value FROM o WHERE late GROUP BY slot), b AS (SELECT slot, {_a} AS value FROM o WHERE NOT late GROUP BY slot) SELECT n.slot, {_c} AS value FROM n LEFT JOIN b ON b.slot = n.slot WHERE b.value IS NULL OR {_c} <> b.value",
    )


# Audits.
def _runs(name: str, spark: SparkSession, d: str):
    if name == "sim":
        fg = _kb(spark, d)
        q = coded(fg, [workloads.RING])
        return fg, Simulation(), q, run(fg, Simulation(), q), ["q", "u", "v"], "bits"
    g = graphs.sparse(spark, d)
    fg = _fg(g)
    if name == "cc":
        return fg, Components(), None, run(fg, Components(), None), ["node", "cid"], "down"
    q = PathQuery((_low(g),))
    return fg, ShortestPaths(), q, run(fg, ShortestPaths(), q), ["node", "dist"], "down"


def _audit(name: str, what: str):
    def go(spark: SparkSession, d: str) -> DataFrame:
        fg, prog, q, r, key, order = _runs(name, spark, d)
        bad = verify.monotone(r.history(), order) if what == "monotone" else verify.is_fixpoint(fg, prog, q, r, key)
        return bad.agg(F.count(F.lit(1)).alias("violations"))

    return go


for _n in ("sssp", "cc", "sim"):
    for _w in ("monotone", "fixpoint"):
        REG.add(f"audit_{_w}_{_n}", _audit(_n, _w), "SELECT 0::BIGINT AS violations")


@REG("invariance_partitioners", "SELECT 0::BIGINT AS differences")
def invariance_partitioners(spark: SparkSession, d: str) -> DataFrame:
    g = graphs.doccopy(spark, d)
    own = [(partition.by_hash(g, 1), 1), (partition.by_hash(g, 3), 3), (partition.by_range(g, 8), 8), (partition.by_label_propagation(g, 4, 2), 4)]
    n = verify.partition_invariance(g, own, lambda fg: components(fg).df, ["node", "cid"])
    return spark.createDataFrame([(n,)], "differences long")


# Updates: the last tenth of the edges arrives later.
def _late(g: Graph) -> tuple[Graph, DataFrame]:
    late = F.col("src") % 10 == 0
    return Graph(g.edges.where(~late), g.directed, g.nodes), g.edges.where(late)


@REG("incr_cc_insert", S.cc(S.SPARSE))
def incr_cc_insert(spark: SparkSession, d: str) -> DataFrame:
    early, new = _late(graphs.sparse(spark, d))
    return incremental.components_insert(components(_fg(early), "contract").df, new).df


@REG("incr_sssp_insert", S.sssp(S.SPARSE, _min_src("sparse")))
def incr_sssp_insert(spark: SparkSession, d: str) -> DataFrame:
    g = graphs.sparse(spark, d)
    early, new = _late(g)
    low = _low(g)
    v = g.vertices()
    early = Graph(early.edges, early.directed, v)
    old = shortest_paths(_fg(early), low).df.select("node", "dist")
    return incremental.paths_insert(_fg(g), old, new, low).df


@REG("incr_sssp_delete_fallback", S.sssp(f"SELECT * FROM ({S.SPARSE}) WHERE src % 10 <> 0", f"SELECT min(src) FROM ({S.SPARSE}) WHERE src % 10 <> 0"))
def incr_sssp_delete_fallback(spark: SparkSession, d: str) -> DataFrame:
    g = graphs.sparse(spark, d)
    early, _ = _late(g)
    low = _low(early)
    old = shortest_paths(_fg(g), low).df.select("node", "dist")
    return incremental.paths_delete(_fg(early), old, low).df


_KBCUT = f"SELECT * FROM ({S.KB}) WHERE NOT (src >> 40 = {6} AND dst >> 40 = {5} AND src % 10 = 0)"


@REG("incr_sim_delete", S.sim(_KBCUT, S.KB_NODES, workloads.RING.labels, workloads.RING.edges))
def incr_sim_delete(spark: SparkSession, d: str) -> DataFrame:
    g = graphs.kb(spark, d)
    gone = (F.shiftright("src", 40) == 6) & (F.shiftright("dst", 40) == 5) & (F.col("src") % 10 == 0)
    before = stash(simulate(_kb_of(g), workloads.RING).df, "before")
    return incremental.simulation_delete(_kb_of(Graph(g.edges.where(~gone), True, g.nodes)), before, workloads.RING).df


@REG("incr_cf_new_ratings")
def incr_cf_new_ratings(spark: SparkSession, d: str) -> DataFrame:
    """Errors on the test ratings before and after a tenth of the training ratings comes later."""
    train, test = _centred(spark, d)
    new = F.pmod(31 * (F.col("src") % (1 << 40)) + 17 * (F.col("dst") % (1 << 40)), F.lit(10)) == 1
    fg = _fg(_rating_graph(train.where(~new)), partition.by_hash, 4)
    old = stash(factorize(fg, _CF).df, "factors")
    grown = incremental.factors_insert(old, train.where(new), FactorQuery(epochs=2, max_rounds=3, gamma=_CF.gamma / 2, lam=_CF.lam))
    return rmse(test, old).withColumn("model", F.lit("old")).union(rmse(test, grown.df).withColumn("model", F.lit("grown")))


@REG("incr_apply_delta", f"SELECT src, dst, weight FROM ({S.SPARSE}) WHERE src % 10 <> 0 UNION ALL SELECT src + 1000000, dst, 7::BIGINT FROM ({S.SPARSE}) WHERE src % 10 = 0")
def incr_apply_delta(spark: SparkSession, d: str) -> DataFrame:
    g = graphs.sparse(spark, d)
    late = g.edges.where("src % 10 = 0")
    delta = late.select(F.lit("delete").alias("op"), "src", "dst", "weight").union(late.select(F.lit("insert"), F.col("src") + 1_000_000, "dst", F.lit(7).cast("long")))
    return incremental.apply(g, delta).edges


@REG("ingest_append", S.cc(S.SPARSE))
def ingest_append(spark: SparkSession, d: str) -> DataFrame:
    """Components of a store that got a tenth of its edges later."""
    g = graphs.sparse(spark, d)
    early, new = _late(g)
    fg = fragments.build(Graph(early.edges, False, g.vertices()), partition.by_range(g, M), M)
    path = fragments.save(fg, new_path(spark, "store"))
    both = new.select("src", "dst", "weight").union(new.select("dst", "src", "weight"))
    incremental.append(path, both)
    return components(fragments.load(spark, path)).df


# Other models.
@REG("adapter_mapreduce_wordcount", "SELECT word AS key, count(*) AS value FROM (SELECT unnest(string_split(text, ' ')) AS word FROM documents) GROUP BY word")
def adapter_wordcount(spark: SparkSession, d: str) -> DataFrame:
    words = lambda df: df.select(F.explode(F.split("text", " ", -1)).alias("key"), F.lit(1).cast("long").alias("value"))
    return adapters.mapreduce(table(spark, d, "documents"), [(words, F.sum)])[0]


@REG("adapter_mapreduce_join", "SELECT c_nationkey AS key, sum(n)::BIGINT AS value FROM (SELECT o_custkey, count(*) AS n FROM orders GROUP BY 1) JOIN customer ON c_custkey = o_custkey GROUP BY 1")
def adapter_join(spark: SparkSession, d: str) -> DataFrame:
    c = table(spark, d, "customer").select("c_custkey", "c_nationkey")
    first = lambda df: df.select(F.col("o_custkey").alias("key"), F.lit(1).cast("long").alias("value"))
    second = lambda df: df.join(c, F.col("key") == F.col("c_custkey")).select(F.col("c_nationkey").alias("key"), "value")
    return adapters.mapreduce(table(spark, d, "orders"), [(first, F.sum), (second, F.sum)])[0]


@REG("adapter_vertex_cc", S.cc(S.SPARSE))
def adapter_vertex_cc(spark: SparkSession, d: str) -> DataFrame:
    return _cid(adapters.vertex_program(_sp(spark, d), lambda ids: ids.copy(), lambda v, w: v).df, "value")


def _order_cells(spark: SparkSession, d: str) -> tuple[DataFrame, int]:
    """``cell, value`` of all orders, numbered 0..n-1 by key, and n."""
    o = table(spark, d, "orders").select("o_orderkey", F.round("o_totalprice").cast("long").alias("value")).sort("o_orderkey")
    at = F.monotonically_increasing_id()
    o = stash(o.select("value", F.shiftright(at, 33).alias("part"), at.bitwiseAND((1 << 33) - 1).alias("pos")), "cells")
    # A row for each partition.
    sizes = sorted(o.groupBy("part").count().collect())
    n, firsts = 0, []
    for part, size in sizes:
        firsts.append((part, n))
        n += size
    first = spark.createDataFrame(firsts, "part long, first long")
    return o.join(F.broadcast(first), "part").select((F.col("first") + F.col("pos")).alias("cell"), "value"), n


_CELLS = "SELECT row_number() OVER (ORDER BY o_orderkey) - 1 AS cell, round(o_totalprice)::BIGINT AS value FROM orders"


@REG("adapter_pram_prefix_sum", f"SELECT cell, (sum(value) OVER (ORDER BY cell))::BIGINT AS value FROM ({_CELLS})")
def adapter_prefix(spark: SparkSession, d: str) -> DataFrame:
    return adapters.prefix_sums(*_order_cells(spark, d))[0]


@REG("adapter_pram_max", f"SELECT max(value) AS value FROM ({_CELLS})")
def adapter_max(spark: SparkSession, d: str) -> DataFrame:
    return adapters.tree_max(*_order_cells(spark, d))[0].where("cell = 0").select("value")


@REG("adapter_pram_crcw_max", f"SELECT max(value) AS value FROM ({_CELLS})")
def adapter_crcw(spark: SparkSession, d: str) -> DataFrame:
    """All processors write to cell 0 in one step; the greatest value wins."""
    cells, _ = _order_cells(spark, d)
    return adapters.pram(cells, 1, lambda s: F.lit(None).cast("long"), lambda s: F.col("value"), target=lambda s: F.lit(0).cast("long"))[0].where("cell = 0").select("value")


# Measures.
REG.add("measure_rounds", lambda s, d: measures.round_table(s, components(_sp(s, d))))
REG.add("measure_mail", lambda s, d: measures.round_table(s, shortest_paths(_fg(g := graphs.road(s, d)), _low(g))).select("round", "mail_rows", "mail_bytes"))
REG.add("comm_by_round", lambda s, d: measures.round_table(s, simulate(_kb(s, d), workloads.RING)).select("round", "mail_rows", "changed_slots"))


@REG("measure_boundedness")
def measure_boundedness(spark: SparkSession, d: str) -> DataFrame:
    return spark.createDataFrame([(i, x) for i, x in enumerate(measures.boundedness(components(_sp(spark, d))))], "round int, work_per_change double")


@REG("measure_skew")
def measure_skew(spark: SparkSession, d: str) -> DataFrame:
    return spark.createDataFrame([(measures.skew(components(_sp(spark, d))),)], "skew double")


@REG("measure_speedup")
def measure_speedup(spark: SparkSession, d: str) -> DataFrame:
    """Workers are the tasks that run the fragments at once."""
    fg = _fg(fragments.written(graphs.trade(spark, d)), partition.by_hash)
    low = _low(fg.graph)
    t = {n: measures.timed(lambda n=n: shortest_paths(fragments.place(fg, n), low).df.count(), 1) for n in (1, 2, 4, 8)}
    return spark.createDataFrame([(n, x) for n, x in measures.speedup(t).items()], "workers int, speedup double")


@REG("measure_scaleup")
def measure_scaleup(spark: SparkSession, d: str) -> DataFrame:
    """``k`` workers on ``k`` copies of the graph."""
    g = graphs.sparse(spark, d)
    t = {}
    for k in (1, 2, 4):
        fg = fragments.place(_fg(graphs.grow(g, k), partition.by_range, 2 * k), k)
        t[k] = measures.timed(lambda fg=fg: components(fg).df.count(), 1)
    return spark.createDataFrame([(k, x) for k, x in measures.scaleup(t).items()], "k int, scaleup double")


_CUT = "SELECT count(DISTINCT node) AS border FROM (SELECT unnest([src, dst]) AS node FROM ({e}) WHERE src % 1099511627776 % {m} <> dst % 1099511627776 % {m})"
REG.add(
    "measure_border_by_m",
    lambda s, d: measures.border_by_fragments(graphs.sparse(s, d), partition.by_modulo, (2, 4, 8, 16)),
    " UNION ALL ".join(f"SELECT {m} AS m, border FROM ({_CUT.format(e=S.SPARSE, m=m)})" for m in (2, 4, 8, 16)),
)


@REG("measure_bytes_synthetic")
def measure_bytes_synthetic(spark: SparkSession, d: str) -> DataFrame:
    """Bytes that shortest paths ship as the graph and the number of fragments grow together."""
    g, rows = graphs.sparse(spark, d), []
    for k in (1, 2, 4):
        r = shortest_paths(_fg(graphs.grow(g, k), partition.by_hash, 2 * k), _low(g))
        rows.append((k, 2 * k, r.rounds, measures.bytes_shipped(r)))
    return spark.createDataFrame(rows, "k int, m int, rounds int, bytes long")


@REG("measure_ingest")
def measure_ingest(spark: SparkSession, d: str) -> DataFrame:
    """Edges a second that a batch of inserts reaches, and the seconds until the answer holds them."""
    early, new = _late(graphs.sparse(spark, d))
    return measures.ingest(spark, stash(components(_fg(early), "contract").df, "cc"), stash(new, "new"))


@REG("measure_ratios")
def measure_ratios(spark: SparkSession, d: str) -> DataFrame:
    """The fragment engine against the vertex-centric baseline on the same components."""
    import time

    g = graphs.sparse(spark, d)
    fg = _fg(g)
    t0 = time.perf_counter()
    r = components(fg)
    t1 = time.perf_counter()
    v = vertex_message.cc(g)
    t2 = time.perf_counter()
    return measures.ratio_table(spark, "fragment", {"fragment": t1 - t0, "vertex": t2 - t1}, {"fragment": measures.bytes_shipped(r), "vertex": measures.message_bytes(v)})


# Association analysis.
_BUY = "SELECT DISTINCT o_custkey, l_partkey, o_orderdate::DATE AS day FROM orders JOIN lineitem ON o_orderkey = l_orderkey"
_ASSOC = f"WITH buy AS ({_BUY}) SELECT x.o_custkey AS a, y.o_custkey AS b, count(DISTINCT x.l_partkey) AS parts FROM buy x JOIN buy y ON x.l_partkey = y.l_partkey AND x.o_custkey < y.o_custkey AND abs(x.day - y.day) <= 3 GROUP BY ALL"
REG.add("association_2hop", workloads.association, _ASSOC)
REG.add("association_staged", lambda s, d: workloads.association(s, d, staged=True), _ASSOC)
REG.add(
    "risk_score",
    workloads.risk_score,
    f"""WITH near AS ({_ASSOC}), pairs AS (SELECT a, b FROM near UNION ALL SELECT b, a FROM near), hits AS (SELECT a, count(*) AS near_flagged FROM pairs JOIN customer ON c_custkey = b AND c_acctbal < -500 GROUP BY a),
mix AS (SELECT o_custkey, count(*) FILTER (WHERE o_orderstatus = 'F') AS finished, count(*) FILTER (WHERE o_orderstatus = 'O') AS open_orders FROM orders GROUP BY 1),
j AS (SELECT c_custkey, round(c_acctbal * 100)::BIGINT AS balance_cents, coalesce(finished, 0) AS finished, coalesce(open_orders, 0) AS open_orders, coalesce(near_flagged, 0) AS near_flagged FROM customer LEFT JOIN mix ON o_custkey = c_custkey LEFT JOIN hits ON a = c_custkey)
SELECT *, trunc(balance_cents / 1000.0)::BIGINT + 10 * finished - 5 * open_orders - 20 * near_flagged AS score FROM j""",
)
REG.add("ingest_batch_counts", lambda s, d: table(s, d, "orders").groupBy("o_orderstatus").agg(F.count(F.lit(1)).alias("n")), "SELECT o_orderstatus, count(*) AS n FROM orders GROUP BY 1")

# Stores.


@REG("sink_partitioned", S.cc(S.SPARSE))
def sink_partitioned(spark: SparkSession, d: str) -> DataFrame:
    path = fragments.save(_sp(spark, d), new_path(spark, "store"))
    return components(fragments.load(spark, path)).df


@REG("sink_bucketed", f"SELECT count(*) AS n FROM ({_OWN} SELECT 1 AS x FROM f)")
def sink_bucketed(spark: SparkSession, d: str) -> DataFrame:
    """Local edges bucketed by fragment in the warehouse."""
    import uuid

    name = f"fragments_{uuid.uuid4().hex[:12]}"
    _sp(spark, d).local.where("not is_copy").write.bucketBy(M, "fid").sortBy("src").saveAsTable(name)
    return spark.table(name).agg(F.count(F.lit(1)).alias("n"))




@REG("source_graph_datasource", f"{_OWN} SELECT fs AS fid, src, dst FROM f UNION ALL SELECT fd, src, dst FROM f WHERE fs <> fd")
def source_graph_datasource(spark: SparkSession, d: str) -> DataFrame:
    from ..sources.datasource import read_store

    return read_store(spark, fragments.save(_sp(spark, d), new_path(spark, "store")))


REG.add("index_labels", lambda s, d: fragments.index(_fg(graphs.kb(s, d), partition.by_modulo, 1)).select("label", "n"), f"SELECT label, count(*) AS n FROM ({S.KB_NODES}) GROUP BY label")
REG.add("index_reverse", lambda s, d: fragments.index(_sp(s, d), "reverse"), f"{_OWN} SELECT fs AS fid, dst AS node, count(*) AS sources FROM f GROUP BY ALL")


@REG("choose_partitioner")
def choose_partitioner(spark: SparkSession, d: str) -> DataFrame:
    from . import optimizer

    rows = [(n, optimizer.choose_partitioner(_BUILD[n](spark, d)).__name__) for n in ("road", "trade", "sparse")]
    return spark.createDataFrame(rows, "graph string, partitioner string")


@REG("query_load_reuse")
def query_load_reuse(spark: SparkSession, d: str) -> DataFrame:
    """Seconds of three path and four pattern queries with one fragmented graph, and with one per query."""
    g = graphs.kb(spark, d)
    starts, asked = workloads.sources(g, 3), _TWENTY[:4]
    rows = [(kind, measures.timed(lambda r=r: workloads.query_load(g, 4, starts, asked, r), 1)) for kind, r in (("reuse", False), ("reload", True))]
    return spark.createDataFrame(rows, "mode string, seconds double")
