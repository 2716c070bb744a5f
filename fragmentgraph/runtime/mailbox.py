"""Routing of changed slots: merge, drop what holders know, address the holders."""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

from .merge import merged


def route(out: DataFrame, holders: DataFrame, merge: str, changed_only: bool = True, parts: int | None = None) -> DataFrame:
    """``out(fid, q, node, value)`` to mail ``(fid, q, node, value)``.

    Values of a slot are merged where its holders are listed, in one exchange
    if ``holders`` is dealt by node to ``parts``.  The only reporter of a slot
    knows its value and gets nothing.
    """
    if parts:
        out = out.repartition(parts, "node")
    best = out.groupBy("q", "node").agg(merged(merge), F.min("fid").alias("low"), F.max("fid").alias("high"))
    mail = best.join(holders.select("node", "fid"), "node")
    if changed_only:
        mail = mail.where((F.col("low") != F.col("high")) | (F.col("fid") != F.col("low")))
    return mail.select("fid", "q", "node", "value")


def against_board(out: DataFrame, board: DataFrame, merge: str) -> DataFrame:
    """Merged slots ``(slot, value)`` of ``out(slot, value)`` that change ``board(slot, value)``."""
    best = out.groupBy("slot").agg(merged(merge))
    j = best.join(board.select("slot", F.col("value").alias("old")), "slot", "left")
    if merge == "and":
        value = F.when(F.col("old").isNull(), F.col("value")).otherwise(F.col("value").bitwiseAND(F.col("old")))
    elif merge == "min":
        value = F.least("value", "old")
    else:
        value = F.greatest("value", "old")
    return j.withColumn("value", value).where(F.col("old").isNull() | (F.col("value") != F.col("old"))).select("slot", "value")
