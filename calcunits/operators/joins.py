"""Other joins that users of units need: interval and as-of joins without a cross product."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def interval_join(points: DataFrame, day: str, spans: DataFrame, start: str, end: str, on: list[str], bucket_days: int = 7) -> DataFrame:
    """Rows of ``points`` whose ``day`` is inside a span with the same ``on``: equi-join on day buckets and a residual test."""
    number = lambda c: F.floor(F.datediff(F.col(c), F.lit("1970-01-01").cast("date")) / bucket_days)
    left = points.withColumn("_bucket", number(day))
    right = spans.withColumn("_bucket", F.explode(F.sequence(number(start), number(end))))
    return left.join(right, [*on, "_bucket"]).where(F.col(day).between(F.col(start), F.col(end))).drop("_bucket")


def as_of(left: DataFrame, right: DataFrame, on: list[str], time: str, values: list[str]) -> DataFrame:
    """``left`` with the last non-null ``values`` of ``right`` at or before its time: one union, one window per key."""
    kinds = dict(right.dtypes)
    both = left.withColumns({f"_{v}": F.lit(None).cast(kinds[v]) for v in values} | {"_side": F.lit(1)}).unionByName(
        right.select(*on, time, *[F.col(v).alias(f"_{v}") for v in values], F.lit(0).alias("_side")), allowMissingColumns=True
    )
    w = Window.partitionBy(*on).orderBy(time, "_side").rowsBetween(Window.unboundedPreceding, 0)
    found: dict[str, Column] = {f"last_{v}": F.last(f"_{v}", ignorenulls=True).over(w) for v in values}
    return both.withColumns(found).where("_side = 1").drop("_side", *[f"_{v}" for v in values])
