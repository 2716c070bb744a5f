"""Contiguous shards of near-equal bytes from global prefix sums, in DataFrame functions only.

Rows are put in order of their id (nulls first, then checksum and size).  They
are dealt to ranges by fixed bounds of the id; a range's total is summed before
any shuffle, the totals (one row for each shuffle partition or 256 MB of these) are turned into prefix
sums and broadcast, and a window inside each range adds the rows before.  With
P bytes before a row of s bytes and T in all, the row belongs to shard
floor((2P + s) * n / 2T): the cuts lie at equal byte targets, so each shard is
within one row of T / n.

Only id, size and checksum are shuffled, never texts.  Defined results: a null
text has size 8 and checksum 0; rows that are equal in id, size and checksum
are interchangeable; an empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window, functions as F

from ..storage import stash
from .ranges import range_bounds, range_count, range_id

HEADER = 8


def balanced_shards(docs: DataFrame, shards: int = 24, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``doc_id, size, text_crc32, law, shard, slot, grown_shard``."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    light = docs.select(F.col(id_col).alias("doc_id"), (F.octet_length(text) + F.lit(HEADER)).cast("long").alias("size"), F.crc32(text).alias("text_crc32"))
    light = stash(light, "sizes")
    dealt = light.withColumn("part", range_id(F.col("doc_id"), range_bounds(light, "doc_id", range_count(light))))
    totals = dealt.groupBy("part").agg(F.sum("size").alias("bytes"), F.count(F.lit(1)).alias("n"))
    earlier = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    whole = Window.partitionBy(F.lit(0))
    base = totals.select(
        F.col("part").alias("p"),
        F.coalesce(F.sum("bytes").over(earlier), F.lit(0)).alias("bytes_before"),
        F.coalesce(F.sum("n").over(earlier), F.lit(0)).alias("rows_before"),
        F.sum("bytes").over(whole).alias("total"),
    )
    inside = Window.partitionBy("part").orderBy(F.col("doc_id").asc_nulls_first(), "text_crc32", "size")
    placed = dealt.join(F.broadcast(base), F.col("part") == F.col("p")).select(
        "doc_id", "size", "text_crc32", "total",
        (F.col("bytes_before") + F.sum("size").over(inside.rowsBetween(Window.unboundedPreceding, 0)) - F.col("size")).alias("before"),
        (F.col("rows_before") + F.row_number().over(inside) - 1).alias("row"),
    )
    placed = stash(placed.withColumn("shard", F.expr(f"least({shards - 1}, ((2 * before + size) * {shards}) div (2 * total))").cast("int")), "shards")
    first = placed.groupBy("shard").agg(F.min("row").alias("first")).withColumnRenamed("shard", "s")
    return placed.join(F.broadcast(first), F.col("shard") == F.col("s")).select(
        "doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", (F.col("row") - F.col("first")).alias("slot"), F.lit(None).cast("int").alias("grown_shard")
    )
