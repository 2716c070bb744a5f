"""Range numbers from fixed bounds: the same in every job, attempt and executor."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, functions as F

#: Bytes of input that a range should hold on average.
RANGE_BYTES = 256 << 20


def range_count(df: DataFrame) -> int:
    """Ranges for a table: one for each ``RANGE_BYTES`` of its estimated size, a shuffle's partitions at least."""
    size = int(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes())
    # Plans without statistics report sizes beyond any table; those get the least number.
    return max(int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")), size // RANGE_BYTES + 1 if size < 1 << 58 else 1)


def range_bounds(df: DataFrame, column: str, parts: int) -> list[int]:
    """At most ``parts - 1`` ascending cut points of a long column, from a mergeable sketch."""
    if parts < 2:
        return []
    at = F.split(F.lit(",".join(str(k / parts) for k in range(1, parts))), ",").cast("array<double>")
    found = df.agg(F.percentile_approx(column, at, max(20_000, 8 * parts))).first()[0]
    return sorted(set(found or []))


def range_id(column: Column, bounds: list[int]) -> Column:
    """How many bounds are at or below the value, by binary search in one constant array; null is 0."""
    if not bounds:
        return F.lit(0)
    array = F.split(F.lit(",".join(map(str, bounds))), ",").cast("array<bigint>")
    n = len(bounds)
    steps = F.array(*[F.lit(1 << k) for k in reversed(range(n.bit_length()))])
    found = F.aggregate(steps, F.lit(0), lambda at, step: F.when((at + step <= n) & (F.get(array, at + step - 1) <= column), at + step).otherwise(at))
    return F.when(column.isNull(), F.lit(0)).otherwise(found).cast("int")
