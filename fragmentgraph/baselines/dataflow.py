"""The same problems as plain joins, group-bys and maps."""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

from ..model import Graph
from ..storage import discard, stash
from .common import Outcome, candidates, gradient_rounds, lost_bits, need_table
from .star_components import star_components


def sssp(g: Graph, source: int, max_rounds: int = 10_000) -> Outcome:
    """A loop over the whole distance table: join, group, compare."""
    arcs = stash(g.arcs(), "arcs")
    dist = stash(g.vertices().where(F.col("id") == source).select(F.col("id").alias("node"), F.lit(0).cast("long").alias("value")), "df")
    k = total = 0
    while k < max_rounds:
        k += 1
        step = arcs.join(dist.withColumnRenamed("node", "src"), "src").select(F.col("dst").alias("node"), (F.col("value") + F.col("weight")).alias("value"))
        nxt = stash(dist.union(step).groupBy("node").agg(F.min("value").alias("value")), "df")
        a, b = (x.agg(F.count(F.lit(1)), F.sum("value")).first() for x in (dist, nxt))
        total += a[0]
        discard(dist)
        dist = nxt
        if a == b:
            break
    all_nodes = g.vertices().select(F.col("id").alias("node")).join(dist, "node", "left")
    return Outcome(all_nodes, k, total)


def cc(g: Graph, max_rounds: int = 10_000) -> Outcome:
    arcs = stash(g.arcs().select("src", "dst"), "arcs")
    lab = stash(g.vertices().select(F.col("id").alias("node"), F.col("id").alias("value")), "df")
    k = 0
    while k < max_rounds:
        k += 1
        step = arcs.join(lab.withColumnRenamed("node", "src"), "src").select(F.col("dst").alias("node"), "value")
        nxt = stash(lab.union(step).groupBy("node").agg(F.min("value").alias("value")), "df")
        same = lab.agg(F.sum(F.col("value") % 1000003)).first() == nxt.agg(F.sum(F.col("value") % 1000003)).first()
        moved = not same or not lab.exceptAll(nxt).isEmpty()
        discard(lab)
        lab = nxt
        if not moved:
            break
    return Outcome(lab, k, 0)


def cc_star(g: Graph) -> Outcome:
    c = star_components(g.edges.select(F.col("src").alias("a"), F.col("dst").alias("b")))
    out = g.vertices().select(F.col("id").alias("node")).join(c, "node", "left").select("node", F.coalesce("component", "node").alias("value"))
    return Outcome(out, 0, 0)


def sim(g: Graph, pattern, max_rounds: int = 10_000) -> Outcome:
    """Repeat: drop candidates without a matching successor for some pattern edge."""
    arcs = stash(g.arcs().select("src", "dst").distinct(), "arcs")
    cand, edges, k = stash(candidates(g, pattern), "cand"), need_table(g, pattern), 0
    size = cand.count()
    while k < max_rounds:
        k += 1
        must = cand.join(F.broadcast(edges), "u").select("u", "v", "w")
        has = arcs.join(cand.select(F.col("u").alias("w"), F.col("v").alias("dst")), "dst").select(F.col("src").alias("v"), "w").distinct()
        bad = must.join(has, ["v", "w"], "left_anti").select("u", "v").distinct()
        cand = stash(cand.join(bad, ["u", "v"], "left_anti"), "cand")
        now = cand.count()
        if now == size:
            break
        size = now
    return Outcome(lost_bits(cand, pattern), k, 0)


def cf(ratings: DataFrame, k: int = 8, gamma: float = 0.002, lam: float = 0.05, rounds: int = 10) -> Outcome:
    return gradient_rounds(ratings, k, gamma, lam, rounds, alternate=False)


def fixed_step(ratings: DataFrame, k: int = 4, gamma_ppm: int = 1000, unit: int = 1_000_000, rounds: int = 1) -> DataFrame:
    """Batch steps in integers (units of 1e-6): sums are free of order, so engines agree bit for bit.

    ``node, d, x``: coordinate d of each vector.  Start: ((key * 7919 + d * 104729) mod 2001 - 1000) * 500.
    """
    r = stash(ratings.select("src", "dst", F.round(F.col("rating") * unit).cast("long").alias("r")), "ratings")
    key = F.col("node") % (1 << 40)
    f = r.select(F.explode(F.array("src", "dst")).alias("node")).distinct().withColumn("d", F.explode(F.sequence(F.lit(0), F.lit(k - 1))))
    f = stash(f.select("node", "d", (((key * 7919 + F.col("d") * 104729) % 2001 - 1000) * 500).alias("x")), "factors")
    for _ in range(rounds):
        j = r.join(f.toDF("src", "d", "xu"), "src").join(f.toDF("dst", "d", "xp"), ["dst", "d"])
        e = j.groupBy("src", "dst", "r").agg(F.sum(F.expr(f"(xu * xp) div {unit}")).alias("s")).select("src", "dst", (F.col("r") - F.col("s")).alias("e"))
        g = j.select("src", "dst", "d", "xu", "xp").join(e, ["src", "dst"])
        both = g.select(F.col("src").alias("node"), "d", F.expr(f"(e * xp) div {unit}").alias("g")).union(g.select("dst", "d", F.expr(f"(e * xu) div {unit}")))
        grad = both.groupBy("node", "d").agg(F.sum("g").alias("g"))
        f = stash(f.join(grad, ["node", "d"], "left").select("node", "d", (F.col("x") + F.expr(f"(coalesce(g, 0) * {gamma_ppm}) div {unit}")).alias("x")), "factors")
    return f


def fixed_objective(ratings: DataFrame, factors: DataFrame, unit: int = 1_000_000) -> DataFrame:
    """Sum over ratings of the absolute error, in units of 1e-6."""
    r = ratings.select("src", "dst", F.round(F.col("rating") * unit).cast("long").alias("r"))
    j = r.join(factors.toDF("src", "d", "xu"), "src").join(factors.toDF("dst", "d", "xp"), ["dst", "d"])
    e = j.groupBy("src", "dst", "r").agg(F.sum(F.expr(f"(xu * xp) div {unit}")).alias("s"))
    return e.agg(F.sum(F.abs(F.col("r") - F.col("s"))).alias("abs_error"), F.count(F.lit(1)).alias("n"))
