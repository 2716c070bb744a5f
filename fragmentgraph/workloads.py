"""Experiment workloads: sources, patterns, query loads, association analysis."""

from __future__ import annotations

import random

from pyspark.sql import DataFrame, SparkSession, functions as F

from . import fragments, partition
from .model import Graph
from .programs.paths import shortest_paths
from .programs.simulation import Pattern, simulate_many
from .sources.tables import table
from .storage import discard

#: The cyclic pattern of six nodes and ten edges on the coarse knowledge graph.
RING = Pattern(("customer:BUILDING", "order:O", "order:F", "part:Brand#1", "supplier", "nation"), ((0, 1), (1, 0), (0, 2), (2, 0), (1, 3), (1, 4), (4, 3), (2, 4), (2, 3), (0, 5)))
#: As RING, but node 5 is a customer that must reach the same order: nothing matches.
DEAD = Pattern(("customer:BUILDING", "order:O", "order:F", "part:Brand#1", "supplier", "customer:MACHINERY"), ((0, 1), (1, 0), (0, 2), (2, 0), (1, 3), (1, 4), (4, 3), (2, 4), (2, 3), (5, 1)))
#: Acyclic: customer to order to part and supplier, supplier to nation to region.
DAG = Pattern(("customer:BUILDING", "order:O", "part:Brand#1", "supplier", "nation", "region:ASIA"), ((0, 1), (1, 2), (1, 3), (3, 4), (4, 5)))


def sources(g: Graph, n: int = 10) -> list[int]:
    """Source nodes by integer mixing of their ids, ties by id."""
    key = (F.col("id") % (1 << 40)) % 1000003 * 7919 % 1000003
    return [r["id"] for r in g.vertices().orderBy(key, "id").limit(n).collect()]


#: Labels of the coarse knowledge graph by kind, and which kinds its edges join.
_LABELS = {
    "customer": [f"customer:{x}" for x in ("AUTOMOBILE", "BUILDING", "FURNITURE", "HOUSEHOLD", "MACHINERY")], "order": ["order:F", "order:O", "order:P"],
    "part": [f"part:Brand#{i}" for i in range(1, 6)], "supplier": ["supplier"], "nation": ["nation"], "region": [f"region:{x}" for x in ("AFRICA", "AMERICA", "ASIA", "EUROPE")],
}
_JOINS = {("customer", "order"), ("order", "customer"), ("order", "part"), ("order", "supplier"), ("supplier", "part"), ("supplier", "nation"), ("customer", "nation"), ("nation", "region")}


def patterns(n: int = 20, nodes: int = 6, edges: int = 10, seed: int = 11) -> list[Pattern]:
    """Patterns drawn as walks over the kinds of the knowledge graph, so that their edges occur in it.

    Each node after the first hangs on an earlier one; more edges follow where the kinds allow them.
    """
    rng, out = random.Random(seed), []
    while len(out) < n:
        kinds, e = [rng.choice(("customer", "order"))], set()
        while len(kinds) < nodes:
            k = rng.randrange(len(kinds))
            near = sorted([(a, b) for a, b in _JOINS if kinds[k] in (a, b)])
            a, b = rng.choice(near)
            kinds.append(b if a == kinds[k] else a)
            e.add((k, len(kinds) - 1) if a == kinds[k] else (len(kinds) - 1, k))
        free = [(i, j) for i in range(nodes) for j in range(nodes) if i != j and (kinds[i], kinds[j]) in _JOINS and (i, j) not in e]
        rng.shuffle(free)
        e |= set(free[: max(0, edges - len(e))])
        if len(e) == edges:
            out.append(Pattern(tuple(rng.choice(_LABELS[x]) for x in kinds), tuple(sorted(e))))
    return out


def query_load(g: Graph, m: int, starts: list[int], asked: list[Pattern], reload: bool = False) -> int:
    """Path and pattern queries on one fragmented graph, or on one built anew for each query."""

    def make():
        own, k = fragments.sized(g, m)
        fg = fragments.settle(fragments.build(own, partition.by_hash(own, k), k))
        discard(own.edges)
        return fg

    def renewed(fg):
        # One graph lies on disk at a time.
        fragments.drop(fg)
        return make()

    fg, done = make(), 0
    for s in starts:
        fg = renewed(fg) if reload else fg
        r = shortest_paths(fg, s)
        done += r.df.count() > 0
        r.forget()
    for p in asked:
        fg = renewed(fg) if reload else fg
        r = simulate_many(fg, [p])
        done += r.df.count() >= 0
        r.forget()
    fragments.drop(fg)
    return done


def association(spark: SparkSession, d: str, days: int = 3, staged: bool = False) -> DataFrame:
    """``a, b, parts``: customers who bought the same part within some days of each other.

    ``staged`` hands tables over between three jobs, as a chain of tools would.
    """
    from .storage import stash

    o, l = table(spark, d, "orders"), table(spark, d, "lineitem")  # noqa: E741
    buy = o.select("o_orderkey", "o_custkey", F.to_date("o_orderdate").alias("day")).join(l.select("l_orderkey", "l_partkey"), F.col("o_orderkey") == F.col("l_orderkey")).select("o_custkey", "l_partkey", "day").distinct()
    buy = stash(buy, "buy") if staged else buy
    n = F.unix_date("day")
    left = buy.select(F.col("o_custkey").alias("a"), "l_partkey", n.alias("d1"), F.explode(F.array(F.floor(n / days) - 1, F.floor(n / days), F.floor(n / days) + 1)).alias("slot"))
    right = buy.select(F.col("o_custkey").alias("b"), "l_partkey", n.alias("d2"), F.floor(n / days).alias("slot"))
    j = left.join(right, ["l_partkey", "slot"]).where(f"a < b and abs(d1 - d2) <= {days}").select("a", "b", "l_partkey").distinct()
    j = stash(j, "pairs") if staged else j
    return j.groupBy("a", "b").agg(F.count(F.lit(1)).alias("parts"))


def risk_score(spark: SparkSession, d: str) -> DataFrame:
    """``c_custkey, balance_cents, finished, open_orders, near_flagged, score``.

    A customer is flagged when the balance is below -500; near means a shared part within three days.
    """
    c, o = table(spark, d, "customer"), table(spark, d, "orders")
    mix = o.groupBy("o_custkey").agg(F.count_if(F.col("o_orderstatus") == "F").alias("finished"), F.count_if(F.col("o_orderstatus") == "O").alias("open_orders"))
    near = association(spark, d)
    both = near.select("a", "b").union(near.select("b", "a"))
    flagged = c.where("c_acctbal < -500").select(F.col("c_custkey").alias("b"))
    hits = both.join(flagged, "b", "left_semi").groupBy("a").agg(F.count(F.lit(1)).alias("near_flagged"))
    cents = F.round(F.col("c_acctbal") * 100).cast("long")
    j = c.select("c_custkey", cents.alias("balance_cents")).join(mix, F.col("c_custkey") == F.col("o_custkey"), "left").join(hits, F.col("c_custkey") == F.col("a"), "left")
    j = j.select("c_custkey", "balance_cents", *[F.coalesce(x, F.lit(0)).alias(x) for x in ("finished", "open_orders", "near_flagged")])
    return j.withColumn("score", F.expr("balance_cents div 1000 + 10 * finished - 5 * open_orders - 20 * near_flagged"))
