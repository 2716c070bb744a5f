"""Parts that several baselines share."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, functions as F

from ..model import Graph
from ..storage import discard, stash


@dataclass
class Outcome:
    df: DataFrame
    rounds: int
    messages: int


def candidates(g: Graph, pattern) -> DataFrame:
    """``u, v``: nodes with the label of a pattern node."""
    spark = g.edges.sparkSession
    labels = spark.createDataFrame([(i, x) for i, x in enumerate(pattern.labels)], "u int, label string")
    return g.vertices().join(F.broadcast(labels), "label").select("u", F.col("id").alias("v"))


def need_table(g: Graph, pattern) -> DataFrame:
    return g.edges.sparkSession.createDataFrame([tuple(e) for e in pattern.edges], "u int, w int")


def lost_bits(alive: DataFrame, pattern) -> DataFrame:
    """The whole answer, or nothing if a pattern node has no match."""
    n = alive.agg(F.countDistinct("u").alias("n")).where(F.col("n") == len(pattern.labels))
    return alive.join(F.broadcast(n)).select("u", "v")


def start_vector(node: str, k: int) -> Column:
    """A start vector by integer mixing, in [-0.5, 0.5]."""
    return F.transform(F.sequence(F.lit(1), F.lit(k)), lambda i: F.pmod(F.xxhash64(F.col(node), i), F.lit(1_000_003)) / 1_000_003.0 - 0.5)


def scaled(a: Column, s: Column | float) -> Column:
    return F.transform(a, lambda x: x * s)


def gradient_rounds(ratings: DataFrame, k: int, gamma: float, lam: float, rounds: int, alternate: bool) -> Outcome:
    """Batch gradient descent as joins and sums."""
    r = stash(ratings.select("src", "dst", "rating"), "ratings")
    f = r.select(F.explode(F.array("src", "dst")).alias("node")).distinct()
    f = stash(f.select("node", start_vector("node", k).alias("f")), "factors")
    messages = 0
    n = r.count()
    users = r.select(F.col("src").alias("node")).distinct().withColumn("user", F.lit(True))
    f = stash(f.join(users, "node", "left").select("node", "f", F.coalesce("user", F.lit(False)).alias("user")), "factors")
    for i in range(rounds):
        j = r.join(f.select(F.col("node").alias("src"), F.col("f").alias("fu")), "src").join(f.select(F.col("node").alias("dst"), F.col("f").alias("fp")), "dst")
        guess = F.aggregate(F.zip_with("fu", "fp", lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)
        j = j.withColumn("e", F.col("rating") - guess)
        to_u = j.select(F.col("src").alias("node"), F.zip_with("fu", "fp", lambda a, b: F.col("e") * b - lam * a).alias("g"))
        to_p = j.select(F.col("dst").alias("node"), F.zip_with("fp", "fu", lambda a, b: F.col("e") * b - lam * a).alias("g"))
        sent = to_u.union(to_p) if not alternate else (to_u if i % 2 == 0 else to_p)
        messages += n * (1 if alternate else 2)
        grad = sent.groupBy("node").agg(F.array(*[F.sum(F.col("g")[d]) for d in range(k)]).alias("g"))
        old, f = f, stash(f.join(grad, "node", "left").select("node", F.when(F.col("g").isNull(), F.col("f")).otherwise(F.zip_with("f", "g", lambda a, b: a + gamma * b)).alias("f"), "user"), "factors")
        discard(old)
    discard(r)
    return Outcome(f.select("node", "f"), rounds, messages)
