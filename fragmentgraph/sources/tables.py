"""Reading the given tables, and edge lists in several formats."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


EDGE_DDL = "src long, dst long, weight long"


def edge_list(spark: SparkSession, path: str, fmt: str = "parquet") -> DataFrame:
    """An edge list with a pinned schema."""
    return spark.read.schema(EDGE_DDL).format(fmt).load(path)


def write_edges(edges: DataFrame, path: str, fmt: str = "parquet") -> None:
    edges.select("src", "dst", "weight").write.mode("overwrite").format(fmt).save(path)


def adjacency_text(spark: SparkSession, path: str) -> DataFrame:
    """Lines ``src<TAB>dst:w dst:w`` as edges."""
    line = spark.read.text(path).select(F.split("value", "\t").alias("p"))
    pair = line.select(F.col("p")[0].cast("long").alias("src"), F.explode(F.split(F.col("p")[1], " ")).alias("x"))
    return pair.select("src", F.split("x", ":")[0].cast("long").alias("dst"), F.split("x", ":")[1].cast("long").alias("weight"))


def write_adjacency_text(edges: DataFrame, path: str) -> None:
    """Lines of adjacency lists; a node of very high degree has several lines."""
    degree = edges.groupBy("src").agg(F.ceil(F.count(F.lit(1)) / 10_000).alias("lines"))
    edges = edges.join(degree, "src")
    part = F.pmod(F.xxhash64("dst"), F.col("lines"))
    item = F.concat_ws(":", F.col("dst").cast("string"), F.col("weight").cast("string"))
    lines = edges.groupBy("src", part.alias("c")).agg(F.array_sort(F.collect_list(item)).alias("x"))
    lines.select(F.concat_ws("\t", F.col("src").cast("string"), F.concat_ws(" ", "x")).alias("value")).write.mode("overwrite").text(path)
