"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

from __future__ import annotations

import json
import os
import time


def main() -> None:
    from pyspark.sql import SparkSession, functions as F

    from fragmentgraph import fragments, graphs, measures, partition, workloads
    from fragmentgraph.baselines import block, vertex_gas, vertex_message
    from fragmentgraph.programs.components import components
    from fragmentgraph.programs.factorize import FactorQuery, factorize
    from fragmentgraph.programs.paths import shortest_paths
    from fragmentgraph.programs.simulation import simulate

    d = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .config("spark.sql.shuffle.partitions", cpus)
        .config("spark.driver.memory", "12g")
        .config("spark.ui.enabled", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    seconds: dict[str, float] = {}
    notes: dict[str, object] = {}

    runs = int(os.environ.get("BENCH_RUNS", "5"))

    def timed(name, fn, repeat=1):
        """The mean of the runs."""
        t = time.perf_counter()
        for _ in range(repeat):
            out = fn()
        seconds[name] = round((time.perf_counter() - t) / repeat, 3)
        return out

    def built(name, g, owners, m=8):
        fg = timed(f"partition_{name}", lambda: fragments.build(g, owners(g, m), m))
        fg.packed.count()
        return fg

    def answer(name, fn, repeat=runs):
        r = timed(name, lambda: (lambda r: (r, r.df.count()))(fn()), repeat)[0]
        notes[f"{name}_rounds"], notes[f"{name}_bytes"] = r.rounds, measures.bytes_shipped(r)
        return r

    road, trade, sparse, kb = graphs.road(spark, d), graphs.trade(spark, d), graphs.sparse(spark, d), graphs.kb(spark, d)
    low = lambda g: g.edges.agg(F.min("src")).first()[0]
    f_road, f_trade, f_kb = built("road", road, partition.by_range), built("trade", trade, partition.by_hash), built("kb", kb, partition.by_hash)
    f_sparse = built("sparse", sparse, partition.by_range)
    answer("sssp_road", lambda: shortest_paths(f_road, low(road)))
    answer("sssp_trade", lambda: shortest_paths(f_trade, low(trade)))
    answer("sssp_trade_recompute", lambda: shortest_paths(f_trade, low(trade), incremental=False), 1)
    answer("cc_sparse", lambda: components(f_sparse))
    timed("cc_sparse_contract", lambda: components(f_sparse, "contract").df.count())
    answer("cc_road", lambda: components(f_road))
    answer("sim_kb", lambda: simulate(f_kb, workloads.RING))
    ratings = graphs.ratings(spark, d)
    mean = ratings.where("not test").agg(F.avg("rating")).first()[0]
    rg = graphs.Graph(ratings.where("not test").select("src", "dst", (F.col("rating") - mean).alias("weight")), True)
    f_cf = built("ratings", rg, partition.by_hash)
    answer("cf_train", lambda: factorize(f_cf, FactorQuery(max_rounds=4)))

    train = ratings.where("not test").select("src", "dst", (F.col("rating") - mean).alias("rating"))
    for name, mod in (("vertex_message", vertex_message), ("vertex_gas", vertex_gas), ("block", block)):
        for problem, ask, k in (
            ("sssp_trade", lambda m: m.sssp(trade, low(trade)), 0), ("cc_sparse", lambda m: m.cc(sparse), 0),
            ("sim_kb", lambda m: m.sim(kb, workloads.RING), 0), ("cf_train", lambda m: m.cf(train, rounds=4) if m is not block else m.cf(train, FactorQuery(max_rounds=4)), 8),
        ):
            o = timed(f"{name}_{problem}", lambda m=mod, ask=ask: (lambda o: (o, o.df.count()))(ask(m)))[0]
            notes[f"{name}_{problem}_rounds"], notes[f"{name}_{problem}_bytes"] = o.rounds, measures.message_bytes(o, k)
    # Message passing on the long lattice needs a round for each hop; it is stopped at 40 and said so.
    o = timed("vertex_message_sssp_road_40_rounds", lambda: vertex_message.sssp(road, low(road), max_rounds=40))
    notes["vertex_message_sssp_road_capped_at"] = o.rounds
    for problem in ("sssp_trade", "cc_sparse", "sim_kb", "cf_train"):
        notes[f"times_faster_{problem}"] = {k: round(seconds[f"{k}_{problem}"] / seconds[problem], 2) for k in ("vertex_message", "vertex_gas", "block")}
        notes[f"bytes_percent_{problem}"] = {k: round(100 * notes[f"{problem}_bytes"] / max(1, notes[f"{k}_{problem}_bytes"]), 2) for k in ("vertex_message", "vertex_gas", "block")}
    # Workers are the tasks that run the fragments at once.
    notes["sssp_road_seconds_by_workers"] = {}
    for n in (1, 2, 4, 8):
        fragments.place(f_road, n)
        timed(f"sssp_road_{n}_workers", lambda: shortest_paths(f_road, low(road)).df.count())
        notes["sssp_road_seconds_by_workers"][n] = seconds[f"sssp_road_{n}_workers"]
    headline = sum(seconds[k] for k in ("sssp_road", "sssp_trade", "cc_sparse", "sim_kb", "cf_train"))
    print(json.dumps({"metric": "headline graph queries", "value": round(headline, 3), "unit": "sec", "queries": seconds, "sf": os.path.basename(d.rstrip("/")), "notes": notes}))
    spark.stop()


if __name__ == "__main__":
    main()
