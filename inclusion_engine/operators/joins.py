"""Joins around the methods: null modes in one place, range and as-of joins."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def equal_join(left: DataFrame, right: DataFrame, on: list[tuple[str, str]], how: str = "inner", nulls: str = "strict", hint: str | None = None) -> DataFrame:
    """Equality join on (left, right) columns; nulls: strict or equal; hint: merge, shuffle_hash, broadcast."""
    cond = None
    for a, b in on:
        t = left[a].eqNullSafe(right[b]) if nulls == "equal" else left[a] == right[b]
        cond = t if cond is None else cond & t
    return left.join(right.hint(hint) if hint else right, cond, how)


def range_join(points: DataFrame, ranges: DataFrame, at: str, low: str, high: str, width: float) -> DataFrame:
    """Points with the ranges [low, high) they fall into; both sides meet in buckets of ``width``, so it is an equality join."""
    bucket = lambda c: F.floor(F.col(c).cast("double") / width)
    left = points.withColumn("_bucket", bucket(at))
    right = ranges.withColumn("_bucket", F.explode(F.sequence(bucket(low), bucket(high))))
    return left.join(right, "_bucket").where((F.col(at) >= F.col(low)) & (F.col(at) < F.col(high))).drop("_bucket")


def asof_join(left: DataFrame, right: DataFrame, on: str, by: list[str], values: list[str]) -> DataFrame:
    """Each left row with the latest right values at or before it, of the same ``by``; one union and one window, no product."""
    marked = left.select(*[F.col(c) for c in left.columns], *[F.lit(None).cast(dict(right.dtypes)[v]).alias(f"_{v}") for v in values], F.lit(1).alias("_side"))
    other = right.select(*[F.col(c) if c in (on, *by) else F.lit(None).cast(dict(left.dtypes)[c]).alias(c) for c in left.columns], *[F.col(v).alias(f"_{v}") for v in values], F.lit(0).alias("_side"))
    held = Window.partitionBy(*by).orderBy(on, "_side").rowsBetween(Window.unboundedPreceding, 0)
    rows = marked.unionByName(other)
    latest = F.last(F.when(F.col("_side") == 0, F.struct(*[f"_{v}" for v in values])), ignorenulls=True).over(held)
    return rows.withColumn("_x", latest).where("_side = 1").select(*left.columns, *[F.col(f"_x._{v}").alias(v) for v in values])
