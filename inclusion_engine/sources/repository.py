"""Coordinates on disk, one folder for each unary inclusion: as lists by left row, or as classes by value, which need no product."""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def write_coordinates(lists: DataFrame, path: str) -> None:
    """``lists`` (u, i, js): a folder for each u, rows sorted by i inside each file, ids sorted inside each list."""
    lists.select("u", "i", F.array_sort("js").alias("js")).repartition("u").sortWithinPartitions("u", "i").write.mode("overwrite").partitionBy("u").parquet(path)


def read_coordinates(spark: SparkSession, path: str, active: Iterable[int] | None = None) -> DataFrame:
    """Only the folders of active unary inclusions are read."""
    rows = spark.read.parquet(path)
    return rows if active is None else rows.where(F.col("u").isin(sorted(active)))


def write_classes(classes: DataFrame, path: str) -> None:
    """``classes`` (u, value, is, js): a folder for each u."""
    classes.write.mode("overwrite").partitionBy("u").parquet(path)


def read_sides(spark: SparkSession, path: str, active: Iterable[int]) -> tuple[DataFrame, DataFrame]:
    """(id, c0, c1, ...) of both sides, with the shared value of each active unary inclusion or null; only their folders are read."""
    rows = read_coordinates(spark, path, active)
    value = [F.max(F.when(F.col("u") == k, F.col("value"))).alias(f"c{k}") for k in sorted(active)]
    left, right = (rows.select("u", "value", F.explode(c).alias("id")).groupBy("id").agg(*value) for c in ("is", "js"))
    return left, right
