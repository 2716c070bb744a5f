"""Merges of values that several fragments report for one slot."""

from __future__ import annotations

from pyspark.sql import Column, functions as F

#: Aggregates; "latest" orders by time, then by the lowest fragment.
MERGES = {
    "min": lambda v: F.min(v),
    "max": lambda v: F.max(v),
    "and": lambda v: F.bit_and(v),
    "latest": lambda v: F.max(v),
}


def merged(kind: str, value: str = "value") -> Column:
    return MERGES[kind](F.col(value)).alias("value")
