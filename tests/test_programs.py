"""Hand-made graphs: the four programs, baselines, audits and updates against sequential answers."""

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from fragmentgraph import adapters, fragments, incremental, partition, verify
from fragmentgraph.baselines import block, dataflow, sequential, vertex_gas, vertex_message
from fragmentgraph.baselines.star_components import star_components
from fragmentgraph.model import Graph, validate
from fragmentgraph.programs.components import Components, components, local_roots
from fragmentgraph.programs.factorize import FactorQuery, factorize, objective, rmse
from fragmentgraph.programs.paths import path_tree, point_to_point, shortest_paths
from fragmentgraph.programs.simulation import Pattern, matches, simulate
from fragmentgraph.runtime import rounds
from fragmentgraph.storage import new_path


def graph(spark, edges, directed=False, labels=None):
    e = spark.createDataFrame(edges, "src long, dst long, weight long")
    n = spark.createDataFrame(list(labels.items()), "id long, label string") if labels else None
    return Graph(e, directed, n)


def owners(spark, where):
    return spark.createDataFrame(list(where.items()), "node long, fid int")


def random_edges(seed, n=40, m=90):
    rng = random.Random(seed)
    return [(rng.randrange(n), rng.randrange(n), rng.randrange(1, 20)) for _ in range(m)]


MICRO = {
    "bounce": [(i, i + 1, 1) for i in range(9)],
    "shortcut": [(0, 1, 5), (1, 2, 5), (2, 3, 5), (3, 4, 5), (0, 10, 1), (10, 4, 1), (4, 5, 1)],
    "island": [(0, 1, 2), (1, 2, 2), (7, 8, 1)],
    "hub": [(0, i, 1 + i % 3) for i in range(1, 60)],
    "loops": [(0, 0, 1), (0, 1, 9), (0, 1, 4), (1, 2, 3)],
    "random": random_edges(1),
}


@pytest.mark.parametrize("name", MICRO)
def test_paths_and_components_equal_the_sequential_answers(spark, name):
    g = graph(spark, MICRO[name])
    arcs, nodes = sequential.collected(g)
    own = {v: v % 2 for v in nodes} if name == "bounce" else {v: v % 3 for v in nodes}
    fg = fragments.build(g, owners(spark, own), 3)
    r = shortest_paths(fg, 0)
    assert {x.node: x.dist for x in r.df.collect()} == sequential.sssp(arcs, nodes, 0)
    c = components(fg)
    want = sequential.cc(arcs, nodes)
    assert {x.node: x.cid for x in c.df.collect()} == want
    assert {x.node: x.cid for x in components(fg, "contract").df.collect()} == want
    if name == "bounce":
        assert r.rounds >= 9  # a hop a round: no partitioner helps
    verify.strict_monotone(r, "down")
    verify.strict_monotone(c, "down")


def test_options_give_the_same_answers(spark):
    g = graph(spark, random_edges(2))
    arcs, nodes = sequential.collected(g)
    want = sequential.sssp(arcs, nodes, 3)
    for own, m in ((partition.by_hash(g, 1), 1), (partition.by_hash(g, 5), 5), (partition.by_range(g, 4), 4)):
        fg = fragments.build(g, own, m)
        for options in ({}, {"incremental": False}, {"changed_only": False}):
            assert {x.node: x.dist for x in shortest_paths(fg, 3, **options).df.collect()} == want
    two = shortest_paths(fg, sources=[3, 5]).df
    assert {x.node: x.dist for x in two.where("q = 1").collect()} == sequential.sssp(arcs, nodes, 5)
    far = max((v for v in want if want[v] is not None), key=lambda v: want[v])
    path = point_to_point(fg, 3, far).orderBy("step").collect()
    assert path[0].node == far and path[-1].node == 3
    near = shortest_paths(fg, 3, max_dist=7).df.where("dist is not null").collect()
    assert {x.node for x in near} == {v for v in want if want[v] is not None and want[v] <= 7}


def test_baselines_agree(spark):
    g = graph(spark, random_edges(3))
    arcs, nodes = sequential.collected(g)
    dist, comp = sequential.sssp(arcs, nodes, 0), sequential.cc(arcs, nodes)
    for mod in (vertex_message, vertex_gas, dataflow, block):
        assert {x.node: x.value for x in mod.sssp(g, 0).df.collect()} == dist, mod
        assert {x.node: x.value for x in mod.cc(g).df.collect()} == comp, mod
    assert {x.node: x.value for x in block.cc(g, precomputed=True).df.collect()} == comp
    assert {x.node: x.value for x in dataflow.cc_star(g).df.collect()} == comp


@pytest.mark.parametrize("local", [0, 10_000])
def test_star_components(spark, local):
    edges = [(a, b) for a, b, _ in random_edges(4, 60, 50)] + [(100, 101), (101, 102), (5, 5)]
    e = spark.createDataFrame(edges, "a long, b long")
    got = {x.node: x.component for x in star_components(e, local=local).collect()}
    nodes = {v: None for p in edges for v in p}
    assert got == sequential.cc([(a, b, 1) for a, b in edges], nodes)
    assert star_components(e.limit(0), local=local).count() == 0


LABELS = {i: "abc"[i % 3] for i in range(40)}
PATTERNS = [
    Pattern(("a", "b"), ((0, 1), (1, 0))),
    Pattern(("a", "b", "c"), ((0, 1), (1, 2), (2, 0))),
    Pattern(("a", "a"), ((0, 0), (0, 1))),
    Pattern(("a", "z"), ((0, 1),)),
    Pattern(("b", "c", "c"), ((0, 1), (0, 2))),
]


@pytest.mark.parametrize("k", range(len(PATTERNS)))
def test_simulation(spark, k):
    edges = [(a, b, 1) for a, b, _ in random_edges(5 + k, 40, 110)] + [(0, 0, 1)]
    g = graph(spark, sorted(set(edges)), True, LABELS)
    arcs, nodes = sequential.collected(g)
    want = sequential.sim(arcs, nodes, PATTERNS[k])
    fg = fragments.build(g, partition.by_hash(g, 4), 4)
    for options in ({}, {"incremental": False}):
        r = simulate(fg, PATTERNS[k], **options)
        assert {(x.u, x.v) for x in r.df.collect()} == want
    assert matches(fg, PATTERNS[k]) == bool(want)
    for mod in (vertex_message, vertex_gas, dataflow):
        assert {(x.u, x.v) for x in mod.sim(g, PATTERNS[k]).df.collect()} == want, mod


def test_falsehood_cascades_over_fragments(spark):
    n = 12
    g = graph(spark, [(i, i + 1, 1) for i in range(n)], True, {i: "a" for i in range(n + 1)})
    fg = fragments.build(g, owners(spark, {i: i % 3 for i in range(n + 1)}), 3)
    assert simulate(fg, Pattern(("a",), ((0, 0),))).df.count() == 0


def test_vertex_cut_and_partitions(spark):
    g = graph(spark, random_edges(8))
    arcs, nodes = sequential.collected(g)
    a = partition.vertex_cut(g, 4)
    own = a.select("fid", F.explode(F.array("src", "dst")).alias("node")).groupBy("node").agg(F.min("fid").alias("fid"))
    fg = fragments.build(g, own, 4, arcs=a)
    assert {x.node: x.cid for x in components(fg).df.collect()} == sequential.cc(arcs, nodes)
    assert {x.node: x.dist for x in shortest_paths(fg, 0).df.collect()} == sequential.sssp(arcs, nodes, 0)
    for own in (partition.by_label_propagation(g, 3, 2), partition.by_hash(g, 3)):
        assert own.count() == own.select("node").distinct().count() == len(nodes)
    fg = fragments.build(g, partition.by_hash(g, 3), 3)
    b = fragments.borders(fg)
    assert {x.node for x in b.where("role='in'").collect()} == {x.node for x in b.where("role='out'").collect()}
    assert partition.quality(fg).agg(F.sum("edges")).first()[0] == len(arcs)


def test_updates(spark):
    edges = random_edges(9)
    early, late = edges[:70], edges[70:]
    g, new = graph(spark, edges), spark.createDataFrame(late, "src long, dst long, weight long")
    arcs, nodes = sequential.collected(g)
    v = spark.createDataFrame([(x, None) for x in nodes], "id long, label string")
    old = Graph(graph(spark, early).edges, False, v)
    fo, fn = (fragments.build(x, partition.by_hash(x, 3), 3) for x in (old, Graph(g.edges, False, v)))
    r = incremental.paths_insert(fn, shortest_paths(fo, 0).df.select("node", "dist"), new, 0)
    assert {x.node: x.dist for x in r.df.collect()} == sequential.sssp(arcs, nodes, 0)
    c = incremental.components_insert(components(fo).df, new)
    assert {x.node: x.cid for x in c.df.collect()} == sequential.cc(arcs, nodes)


def test_small_change_costs_little(spark):
    n = 2000
    g = graph(spark, [(i, i + 1, 1) for i in range(n)])
    far = Graph(g.edges.union(spark.createDataFrame([(n, n + 1, 1)], "src long, dst long, weight long")), False)
    fg = fragments.build(g, partition.by_range(g, 4), 4)
    old = shortest_paths(fg, 0)
    f2 = fragments.build(far, partition.by_range(far, 4), 4)
    new = incremental.paths_insert(f2, old.df.select("node", "dist"), spark.createDataFrame([(n, n + 1, 1)], "src long, dst long, weight long"), 0)
    assert new.changed.count() == 1


def test_resume(spark):
    g = graph(spark, [(i, i + 1, 1) for i in range(20)])
    fg = fragments.build(g, partition.by_modulo(g, 3), 3)
    from fragmentgraph.programs.paths import PathQuery, ShortestPaths

    part = rounds.run(fg, ShortestPaths(), PathQuery((0,)), max_rounds=5)
    path = new_path(spark, "manifest")
    rounds.save_manifest(part, path)
    done = rounds.resume(fg, ShortestPaths(), PathQuery((0,)), path)
    assert {x.node: x.dist for x in done.df.collect()} == {i: i for i in range(21)}


def test_store_round_trip(spark):
    g = graph(spark, random_edges(10))
    fg = fragments.build(g, partition.by_hash(g, 3), 3)
    again = fragments.load(spark, fragments.save(fg))
    assert verify.same(components(fg).df, components(again).df)


def test_fragments_do_not_move(spark):
    """A round's plan holds mail and file names; two exchanges merge the mail and collect it by fragment."""
    g = graph(spark, random_edges(11))
    fg = fragments.build(g, partition.by_hash(g, 3), 3)
    home, holders = rounds.homes(fg)
    assert home.columns == ["fid", "file"]
    out = spark.createDataFrame([(0, 0, 1, 1)], "fid int, q int, node long, value long")
    mail = rounds.route(out, holders, "min", True, fg.shards)
    boxes = mail.repartition(fg.shards, "fid").groupBy("fid").agg(F.collect_list("node").alias("m"))
    plan = home.join(boxes, "fid")._jdf.queryExecution().executedPlan().toString()
    own = "".join(x for x in plan.split("\n") if "Exchange" in x)
    assert plan.split("InMemoryRelation")[0].count("Exchange hashpartitioning(node") <= 1 and "CartesianProduct" not in plan and "nodes" not in own
    f = fragments.opened(home.first().file)
    assert (f.back[1][1:] - f.back[1][:-1]).sum() == len(f.target) and (f.cost == f.weight.astype(int)).all()


@pytest.mark.parametrize("k", range(3))
def test_shipping_everything_gives_the_same_and_costs_more(spark, k):
    g = graph(spark, random_edges(30 + k))
    fg = fragments.build(g, partition.by_hash(g, 3), 3)
    for run in (lambda **o: components(fg, **o), lambda **o: shortest_paths(fg, 1, **o)):
        a, b = run(), run(changed_only=False)
        assert verify.same(a.df, b.df) and sum(x["mail_rows"] for x in b.metrics) >= sum(x["mail_rows"] for x in a.metrics)
    cut = shortest_paths(fg, 1, max_rounds=1)
    assert not cut.converged and a.converged


def test_adapters(spark):
    m = spark.createDataFrame([(i, i * i % 17) for i in range(37)], "cell long, value long")
    got, n = adapters.prefix_sums(m, 37)
    assert {x.cell: x.value for x in got.collect()} == dict(enumerate(np.cumsum([i * i % 17 for i in range(37)]).tolist())) and n == 12
    assert adapters.tree_max(m, 37)[0].where("cell = 0").first().value == 16
    g = graph(spark, random_edges(12))
    arcs, nodes = sequential.collected(g)
    fg = fragments.build(g, partition.by_hash(g, 3), 3)
    r = adapters.vertex_program(fg, lambda ids: ids.copy(), lambda v, w: v)
    assert {x.node: x.value for x in r.df.collect()} == sequential.cc(arcs, nodes)
    # One hop a round: as many rounds as the vertex-centric engine, whatever the fragments.
    path = graph(spark, [(i, i + 1, 2) for i in range(12)])
    for m in (1, 3):
        v = adapters.vertex_program(fragments.build(path, partition.by_hash(path, m), m), lambda ids: np.where(ids == 0, 0, 1 << 62), lambda v, w: v + w)
        assert {x.node: x.value for x in v.df.collect()} == {i: 2 * i for i in range(13)} and abs(v.rounds - vertex_message.sssp(path, 0).rounds) <= 1
    high = adapters.vertex_program(fragments.build(path, partition.by_hash(path, 3), 3), lambda ids: ids.copy(), lambda v, w: v, "max")
    assert {x.value for x in high.df.collect()} == {12}
    # Concurrent writes: the merge decides; cells that nobody writes stay.
    one, n = adapters.pram(m0 := spark.createDataFrame([(i, i * 3 % 7) for i in range(9)], "cell long, value long"), 1, lambda s: F.lit(None).cast("long"), lambda s: F.col("value"), "sum", lambda s: F.col("cell") % 2)
    assert {x.cell: x.value for x in one.collect()} == {i: sum(j * 3 % 7 for j in range(9) if j % 2 == i) if i < 2 else i * 3 % 7 for i in range(9)} and n == 2


def test_factorize_learns_a_rank_one_table(spark):
    rows = [(u, 100 + p, float((u % 3 + 1) * (p % 4 - 1.5))) for u in range(24) for p in range(20)]
    r = spark.createDataFrame(rows, "src long, dst long, rating double")
    g = Graph(r.select("src", "dst", F.col("rating").alias("weight")), True)
    fg = fragments.build(g, partition.by_modulo(g, 3), 3)
    out = factorize(fg, FactorQuery(k=4, gamma=0.05, lam=0.01, batch=16, epochs=6, max_rounds=12))
    assert rmse(r, out.df).first().rmse < 0.6
    few = factorize(fg, FactorQuery(k=4, gamma=0.05, lam=0.01, batch=16, epochs=1, max_rounds=1))
    assert objective(r, out.df, 0.01).first().objective < objective(r, few.df, 0.01).first().objective


def test_empty_and_bad_graphs(spark):
    e = spark.createDataFrame([], "src long, dst long, weight long")
    g = Graph(e, False, spark.createDataFrame([(1, None), (2, None)], "id long, label string"))
    fg = fragments.build(g, partition.by_modulo(g, 4), 4)
    assert {x.node: x.cid for x in components(fg).df.collect()} == {1: 1, 2: 2}
    assert {x.node: x.dist for x in shortest_paths(fg, 1).df.collect()} == {1: 0, 2: None}
    with pytest.raises(ValueError):
        validate(graph(spark, [(0, 1, -1)]))


def test_path_tree_is_tight(spark):
    g = graph(spark, random_edges(13))
    fg = fragments.build(g, partition.by_hash(g, 3), 3)
    d = shortest_paths(fg, 0).df.select("node", "dist")
    dist = {x.node: x.dist for x in d.collect()}
    tree = path_tree(fg, d).collect()
    assert len(tree) == sum(1 for x in dist.values() if x)
    assert all(dist[t.src] < dist[t.dst] for t in tree)


def test_local_roots():
    assert local_roots(5, np.array([4, 1]), np.array([1, 2])).tolist() == [0, 1, 1, 3, 1]
    assert Components.merge == "min"


def test_seq_sgd_trains_on_and_scores_every_rating(spark, monkeypatch):
    from fragmentgraph.plans import engine_queries

    d = "/root/testdata/sf0.01"
    n = engine_queries._centred(spark, d)[0].count()
    assert n > 20_000 and engine_queries.seq_sgd(spark, d).first().n == n
    monkeypatch.setattr(sequential, "MOST", n - 1)
    with pytest.raises(ValueError, match="small graphs"):
        engine_queries.seq_sgd(spark, d)


def test_doccopy_keeps_lines_of_many_documents(spark, tmp_path):
    from fragmentgraph import catalog, graphs

    line = "a license line that many documents hold"
    texts = [f"{line}\nbody of its own, number {i}" for i in range(50)] + ["a line that two documents hold\nshort"] * 2
    spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    e = sorted((r.src % (1 << 40), r.dst % (1 << 40)) for r in graphs.doccopy(spark, str(tmp_path)).edges.collect())
    assert e == [(0, i) for i in range(1, 50)] + [(50, 51)]
    q = catalog.queries()
    assert sorted(tuple(r) for r in q["agg_component_sizes"](spark, str(tmp_path)).collect()) == [(2, 1), (50, 1)]
    for name in ("cc_doccopy", "ship_all_cc"):
        assert {r.node % (1 << 40): r.cid % (1 << 40) for r in q[name](spark, str(tmp_path)).collect()} == {i: 0 if i < 50 else 50 for i in range(52)}


def test_str_normalise_covers_every_text(spark, tmp_path):
    import hashlib
    import re

    from fragmentgraph import catalog

    texts = [f" Text {i} of 12 and {i * i}A " for i in range(30)] + [None, ""]
    spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    got = {r.doc_id: r.h for r in catalog.queries()["str_normalise"](spark, str(tmp_path)).collect()}
    assert got == {i: None if x is None else hashlib.md5(re.sub("[0-9]+", "#", x).lower().strip(" ").encode()).hexdigest() for i, x in enumerate(texts)}


def test_pram_covers_every_order(spark, tmp_path):
    import itertools

    from fragmentgraph import catalog

    rows = [(3 * i + 5, float((i * 7919) % 1009)) for i in range(1300)]
    spark.createDataFrame(rows[::-1], "o_orderkey long, o_totalprice double").write.parquet(f"{tmp_path}/orders.parquet")
    q = catalog.queries()
    got = sorted((r.cell, r.value) for r in q["adapter_pram_prefix_sum"](spark, str(tmp_path)).collect())
    assert got == list(enumerate(itertools.accumulate(int(v) for _, v in rows)))
    assert q["adapter_pram_max"](spark, str(tmp_path)).first().value == max(int(v) for _, v in rows)


def test_append_rebuilds_what_it_touches(spark):
    g = graph(spark, [(1, 2, 1), (3, 4, 1), (5, 6, 1)])
    fg = fragments.build(g, owners(spark, {1: 0, 2: 0, 3: 1, 4: 1, 5: 2, 6: 2}), 3)
    path = fragments.save(fg)
    incremental.append(path, spark.createDataFrame([(2, 3, 1), (3, 2, 1)], "src long, dst long, weight long"))
    again = fragments.load(spark, path)
    assert {x.node: x.cid for x in components(again).df.collect()} == {1: 1, 2: 1, 3: 1, 4: 1, 5: 5, 6: 5}
    assert {x.node: x.dist for x in shortest_paths(again, 1).df.collect()} == {1: 0, 2: 1, 3: 2, 4: 3, 5: None, 6: None}


def test_new_ratings_move_only_what_they_touch(spark):
    rng = np.random.default_rng(2)
    a, b = rng.random(30), rng.random(20)
    rows = [(u, 100 + p, float(a[u] * b[p])) for u in range(30) for p in range(20) if (u + p) % 2]
    train = spark.createDataFrame(rows, "src long, dst long, rating double")
    g = Graph(train.select("src", "dst", train.rating.alias("weight")), True)
    q = FactorQuery(k=2, epochs=10, max_rounds=8, gamma=0.1, lam=0.01)
    old = factorize(fragments.build(g, partition.by_hash(g, 2), 2), q).df
    new = spark.createDataFrame([(3, 101, 5.0), (99, 102, 1.0)], "src long, dst long, rating double")
    r = incremental.factors_insert(old, new, FactorQuery(k=2, epochs=20, max_rounds=4, gamma=0.1, lam=0.01), 2)
    before, after = ({x.node: x.f for x in df.collect()} for df in (old, r.df))
    assert {n for n in after if before.get(n) != after[n]} == {3, 101, 99, 102} == {x.node for x in r.changed.collect()}
    assert rmse(new, r.df).first().rmse < rmse(new.where("src = 3"), old).first().rmse


def test_unsettled_components_are_refused(spark):
    e = spark.createDataFrame([(i, i + 1) for i in range(200)], "a long, b long")
    with pytest.raises(RuntimeError):
        star_components(e, max_rounds=1, local=0)


def test_patterns_occur(spark):
    from fragmentgraph import workloads

    asked = workloads.patterns(20)
    assert len(asked) == 20 and all(len(p.labels) == 6 and len(p.edges) == 10 for p in asked)


def test_point_to_point(spark):
    g = graph(spark, random_edges(17, 30, 60))
    fg = fragments.build(g, partition.by_hash(g, 3), 3)
    dist = {x.node: x.dist for x in shortest_paths(fg, 0).df.collect()}
    arcs = {(x.src, x.dst): x.weight for x in g.arcs().orderBy("weight", ascending=False).collect()}
    for target in (7, 19):
        path = sorted(point_to_point(fg, 0, target).collect(), key=lambda x: x.step)
        if dist[target] is None:
            assert not path
            continue
        assert [x.node for x in path][0] == target and path[-1].node == 0 and [x.step for x in path] == list(range(len(path)))
        assert all(y.dist + arcs[y.node, x.node] == x.dist for x, y in zip(path, path[1:])) and path[0].dist == dist[target]


def test_more_edges_give_more_fragments_of_one_size(spark):
    labels = {i: "abc"[i % 3] for i in range(60)}
    edges = [(a, b, 1) for a, b, _ in random_edges(5, 60, 400)] + [(0, 900, 1), (901, 1, 1)]  # two ends that the node table lacks
    g = graph(spark, edges, True, labels)
    p = Pattern(("a", "b", "c"), ((0, 1), (1, 2), (2, 0)))
    big, m = fragments.sized(g, 2, arcs=50)
    assert m == 9 and fragments.sized(g, 20, arcs=50)[1] == 20
    fg = fragments.build(big, partition.by_hash(big, m), m)
    assert max(len(r["target"]) // 4 for r in fg.packed.collect()) < 402 // 3
    assert {len(r["weight"]) for r in fg.packed.collect()} == {8}
    want = sequential.sim([e for e in edges if max(e[:2]) < 900], labels, p)
    assert {tuple(r) for r in simulate(fg, p).df.collect()} == want and want
    assert {tuple(r) for r in simulate(fg, p, incremental=False).df.collect()} == want


def test_masks_of_large_patterns(spark):
    n = 40
    g = graph(spark, [(i, i + 1, 1) for i in range(n - 1)], True, {i: f"x{i}" for i in range(n)})
    p = Pattern(tuple(f"x{i}" for i in range(n)), tuple((i, i + 1) for i in range(n - 1)))
    for size in (8, 9, 17, 33):
        part = Pattern(p.labels[:size], p.edges[: size - 1])
        fg = fragments.build(g, partition.by_hash(g, 3), 3)
        assert sorted(map(tuple, simulate(fg, part).df.collect())) == [(i, i) for i in range(size)]


def test_sequential_tasks_equal_the_lists(spark):
    g = graph(spark, random_edges(21))
    arcs, nodes = sequential.collected(g)
    e = g.edges.select("src", "dst", "weight")
    got = sequential.in_one_task(e, sequential.sssp_task(0), "node long, dist long")
    assert {x.node: x.dist for x in got.collect()} == sequential.sssp(arcs, nodes, 0)
    got = sequential.in_one_task(e, sequential.cc_task, "node long, cid long")
    assert {x.node: x.cid for x in got.collect()} == sequential.cc(arcs, nodes)


@pytest.mark.parametrize("k", range(len(PATTERNS)))
def test_sequential_simulation_in_a_task_equals_the_lists(spark, k):
    g = graph(spark, [(a, b, 1) for a, b, _ in random_edges(5 + k, 40, 110)] + [(0, 0, 1)], True, LABELS)
    arcs, nodes = sequential.collected(g)
    got = sequential.in_one_task(sequential.sim_rows(g, PATTERNS[k]), sequential.sim_task(PATTERNS[k]), "u int, v long")
    assert {(x.u, x.v) for x in got.collect()} == sequential.sim(arcs, nodes, PATTERNS[k])


def test_sequential_steps_in_turns_keep_their_order(spark, monkeypatch):
    monkeypatch.setattr(sequential, "CHUNK", 100)
    rng = np.random.default_rng(4)
    rows = [(u, 100 + p, float(rng.random())) for u in range(20) for p in range(15) if rng.random() < 0.7]
    want = sequential.sgd(rows, k=3, epochs=4)
    cols = dict(zip(("src", "dst", "rating"), map(np.array, zip(*rows[::-1], strict=True)), strict=True))
    got = sequential.sgd_task(k=3, epochs=4)(cols)
    assert got["node"].to_pylist() == sorted(want)
    assert np.allclose(np.array(got["f"].to_pylist()), [want[v] for v in sorted(want)], rtol=0, atol=1e-12)


def test_sequential_queries_take_more_than_a_list_may_hold(spark, monkeypatch):
    from fragmentgraph.plans import engine_queries

    monkeypatch.setattr(sequential, "LISTED", 1)
    assert engine_queries._sequential("cc")(spark, "/root/testdata/sf0.001").count() > 100


def test_nearest_of_many_blocks_with_ties(spark, monkeypatch, tmp_path):
    from fragmentgraph import graphs, nearest

    monkeypatch.setattr(nearest, "ROWS", 50)
    rng = np.random.default_rng(6)
    x = rng.integers(-2, 3, (170, 4)).astype(float)
    v = spark.createDataFrame([(i, x[i].tolist()) for i in range(170)], "id long, x array<double>")
    s = x @ x.T
    for others in (False, True):
        want = {(i, j) for i in range(170) for j in sorted((j for j in range(170) if not (others and i == j)), key=lambda j: (-s[i, j], j))[:3]}
        got = nearest.nearest(v, v, 3, others).collect()
        assert {(r.src, r.dst) for r in got} == want and all(r.score == s[r.src, r.dst] for r in got)
    # Ids that span more than 64 blocks were refused.
    e = spark.createDataFrame([(i * 1024, rng.random(4).tolist()) for i in range(70)], "vec_id long, embedding array<float>")
    e.write.parquet(f"{tmp_path}/embeddings.parquet")
    assert graphs.knn(spark, str(tmp_path)).edges.count() == 210


def test_factors_are_written_and_mail_is_read_by_fragment(spark):
    import pyarrow as pa

    rows = [(u, 100 + p, float(u * p % 5)) for u in range(9) for p in range(8)]
    g = Graph(spark.createDataFrame(rows, "src long, dst long, weight double"), True)
    fg = fragments.build(g, partition.by_modulo(g, 3), 3)
    r = factorize(fg, FactorQuery(k=2, max_rounds=3))
    # Spark must not take the vectors for a small table: they came from three rows of file names.
    assert r.df._stash_path and r.metrics[1]["mail_rows"] > 0
    b = [pa.record_batch([pa.array(f, pa.int32()), pa.array(n, pa.int64())], names=["fid", "node"]) for f, n in (([1, 1, 2], [5, None, 6]), ([], []), ([2, 4], [7, None]))]
    assert [(f, t["node"].to_pylist()) for f, t in rounds._boxes(iter(b))] == [(1, [5]), (2, [6, 7]), (4, [])]


def test_many_places_of_one_distance_are_expanded_at_once(monkeypatch):
    """recompute_sssp, measure_speedup: every node was taken from a heap on its own."""
    from fragmentgraph.fragments import Fragment
    from fragmentgraph.programs import paths

    rng = np.random.default_rng(4)
    n, m = 400, 6000
    src, dst, w = np.sort(rng.integers(0, n, m)), rng.integers(0, n, m), rng.integers(0, 6, m)
    owned = np.arange(n) % 3 > 0
    values = {"nodes": np.arange(n) * 2, "owned": owned, "border": ~owned, "label": np.zeros(n, np.int32), "indptr": np.searchsorted(src, np.arange(n + 1)), "target": dst.astype(np.int32), "weight": w.astype(float)}
    frag = Fragment({"fid": 0} | {k: v.tobytes() for k, v in values.items()})
    pops, pop = [], paths.heapq.heappop
    monkeypatch.setattr(paths.heapq, "heappop", lambda heap: pops.append(1) or pop(heap))
    query, program = paths.PathQuery((2,)), paths.ShortestPaths()
    got = program.solve(query, frag)
    want = np.full(n, paths.FAR)
    want[1] = 0
    for _ in range(n):
        np.minimum.at(want, dst, want[src] + w)
    assert got.state[0][0].tolist() == want.tolist() and len(pops) < n // 2
    assert got.node.tolist() == np.flatnonzero(~owned & (want < paths.FAR)).__mul__(2).tolist()
    mail = np.flatnonzero(~owned)[:50]
    again = program.resolve(query, frag, got.state, np.zeros(50, np.int32), mail * 2, want[mail])
    assert again.state[0][0].tolist() == want.tolist() and not len(again.node)


def test_disk_is_given_back(spark):
    """shuffle files, reports and states of all rounds stayed on disk until the end."""
    import os
    import time

    from fragmentgraph.storage import file_system, shared_dir, stash

    def shuffles():
        dirs = spark._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager().localDirs()
        return {f for d in dirs for _, _, names in os.walk(d.getPath()) for f in names if f.startswith("shuffle_")}

    before = shuffles()
    out = stash(spark.range(10_000).groupBy((F.col("id") % 977).alias("k")).agg(F.count(F.lit(1)).alias("n")), "t")
    deadline = time.time() + 20
    while shuffles() - before and time.time() < deadline:
        time.sleep(0.2)
    assert not shuffles() - before and out.agg(F.sum("n")).first()[0] == 10_000
    root = file_system(shared_dir(spark))[1] + "/fragmentgraph"
    known = set(os.listdir(root))
    e = spark.range(600).select((F.col("id") % 40).alias("src"), (1000 + F.col("id") * 7 % 45).alias("dst"), (F.col("id") % 5).cast("double").alias("weight")).dropDuplicates(["src", "dst"])
    g = Graph(e, True)
    fg = fragments.build(g, partition.by_hash(g, 3), 3)
    q = FactorQuery(k=2, max_rounds=6)
    r = factorize(fg, q)
    new = set(os.listdir(root)) - known
    assert r.rounds == 6 and sum(x.startswith("round-") for x in new) == 1
    (run_dir,) = (x for x in new if x.startswith("run-"))
    assert all(1 <= len(os.listdir(f"{root}/{run_dir}/{x}")) <= 2 for x in os.listdir(f"{root}/{run_dir}"))
    with pytest.raises(ValueError):
        r.history()
    whole = factorize(fg, q, history=True)
    assert whole.history().select("round").distinct().count() == 6 - 1
    a, b = ({x.node: x.f for x in df.collect()} for df in (r.df, whole.df))
    assert a == b


def test_many_fragments_take_few_tasks(spark, monkeypatch):
    """a task and a file for each of very many fragments filled the driver."""
    import glob

    monkeypatch.setattr(fragments, "SINGLE", 4)
    monkeypatch.setattr(fragments, "TASKS", 4)
    g = graph(spark, random_edges(8, 120, 300) + [(500, 0, 2), (0, 501, 3)])
    arcs, nodes = sequential.collected(g)
    fg = fragments.build(g, partition.by_modulo(g, 40), 40, 2)
    assert sorted(r.fid for r in fg.packed.collect()) == sorted({v % 40 for v in nodes})
    assert {x.node: x.dist for x in shortest_paths(fg, 0).df.collect()} == sequential.sssp(arcs, nodes, 0)
    loaded = fragments.load(spark, fragments.save(fg, new_path(spark, "store")))
    for x in (fg, loaded):
        assert len(glob.glob(fragments.stored(x)._stash_path.removeprefix("file://") + "/part-*")) <= 4
    fg, owned = block.blocks(g, 8)
    assert fg.m > 4 and {x.node: x.cid for x in components(fg).df.collect()} == sequential.cc(arcs, nodes)
    assert sum(np.frombuffer(r.owned, bool).sum() for r in fg.packed.collect()) == owned.count() == len(nodes)


def test_gathered_gradients_equal_the_joined_ones(spark, monkeypatch):
    """vg_cf joined ratings with vectors twice a round and shuffled a gradient for each end of each rating."""
    from fragmentgraph.baselines import common, gather

    rng = np.random.default_rng(9)
    rows = [(u, 1000 + p, float(rng.random() * 4)) for u in range(40) for p in range(30) if rng.random() < 0.4] + [(0, 1000, 2.5), (0, 1000, 2.5)]
    r = spark.createDataFrame(rows, "src long, dst long, rating double")
    want = common.gradient_rounds(r, 5, 0.02, 0.05, 4, alternate=False)
    want_f = {x.node: x.f for x in want.df.collect()}
    for reads, chunk in ((4_000_000, 1 << 16), (100, 7)):
        monkeypatch.setattr(gather, "READS", reads)
        monkeypatch.setattr(gather, "CHUNK", chunk)
        got = vertex_gas.cf(r, 5, 0.02, 0.05, 4)
        got_f = {x.node: x.f for x in got.df.collect()}
        assert got_f.keys() == want_f.keys() and got.df.count() == len(got_f)
        assert np.allclose([got_f[v] for v in got_f], [want_f[v] for v in got_f], rtol=0, atol=1e-12)
        assert (got.rounds, got.messages) == (want.rounds, want.messages)
    plan = got.df._jdf.queryExecution().toString()
    assert "Join" not in plan
    assert vertex_gas.cf(r.limit(0)).df.count() == 0


def test_nearest_compares_few_groups(spark, monkeypatch):
    """cf_recommend compared all users with all items."""
    from fragmentgraph import nearest

    rng = np.random.default_rng(12)
    for d, spread in ((8, 0.1), (3, 2.0)):
        x = rng.normal(size=(6, d))[rng.integers(0, 6, 700)] + spread * rng.normal(size=(700, d))
        y = rng.normal(size=(9, d))[rng.integers(0, 9, 5000)] + spread * rng.normal(size=(5000, d))
        y[rng.integers(0, 5000, 500)] = y[0]  # equal vectors: ties by id
        x[0] = 0
        frame = lambda z, first=0: spark.createDataFrame([(first + i, v.tolist()) for i, v in enumerate(z)], "id long, x array<double>")
        for bytes_ in (16 << 20, 8 * d * 900):
            monkeypatch.setattr(nearest, "ROWS", 100)
            monkeypatch.setattr(nearest, "BYTES", bytes_)
            got = {}
            for r in nearest.nearest(frame(x), frame(y), 5).collect():
                got.setdefault(r.src, []).append((r.score, r.dst))
            s = x @ y.T
            for i in range(700):
                want = sorted(range(5000), key=lambda j: (-s[i, j], j))[:5]
                mine = sorted(got[i], key=lambda z: (-z[0], z[1]))
                assert np.allclose([z[0] for z in mine], s[i, want], rtol=0, atol=1e-9)
                assert [z[1] for z in mine] == want or np.ptp(s[i, want]) < 1e-9 or len(np.unique(s[i, want].round(9))) < 5
    # Bounds hold, and most groups are left out where vectors lie in clusters.
    y = y[nearest._order(y)]
    assert sorted(nearest._order(x).tolist()) == list(range(700))
    u = x[1:] / np.linalg.norm(x[1:], axis=1, keepdims=True)
    top = np.maximum.reduceat(u @ y.T, np.arange(0, 5000, nearest.GROUP), axis=1)
    bound = nearest._Groups(y).bounds(u)
    floor = np.sort(u @ y.T, axis=1)[:, -5]
    assert (bound >= top).all() and (bound >= floor[:, None]).mean() < 0.3


def test_query_load_leaves_nothing(spark, monkeypatch):
    """every fragmented graph of a load stayed on disk, with the reports and states of every query."""
    import os

    from fragmentgraph import workloads
    from fragmentgraph.storage import file_system, shared_dir

    labels = {i: "abc"[i % 3] for i in range(60)}
    g = graph(spark, [e for e in random_edges(5, 60, 400)], True, labels)
    p = Pattern(("a", "b", "c"), ((0, 1), (1, 2), (2, 0)))
    graphs_on_disk, build = [], fragments.build
    fragments.stored(fragments.build(g, partition.by_hash(g, 2), 2))
    root = file_system(shared_dir(spark))[1] + "/fragmentgraph"
    known = set(os.listdir(root))
    monkeypatch.setattr(fragments, "build", lambda *a: graphs_on_disk.append(len([x for x in set(os.listdir(root)) - known if x.startswith("fragments-")])) or build(*a))
    for reload, made in ((False, 1), (True, 4)):
        graphs_on_disk.clear()
        kept = spark.sparkContext._jsc.getPersistentRDDs().size()
        assert workloads.query_load(g, 2, [0, 3], [p], reload) == 3
        assert graphs_on_disk == [0] * made
        assert spark.sparkContext._jsc.getPersistentRDDs().size() == kept
    left = [x for x in set(os.listdir(root)) - known if os.listdir(f"{root}/{x}")]
    assert not [x for x in left if x.startswith(("fragments-", "edges-", "owners-", "arcs-", "packed-", "holders-", "copies-", "files-", "round-", "run-"))], left
