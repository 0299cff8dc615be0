"""SQL functions: keep_maximal, meet, mask_arity, implied_by and the table function expand_inclusions."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import masks


@F.pandas_udf(T.ArrayType(T.LongType()))
def keep_maximal_udf(family: pd.Series) -> pd.Series:
    return family.map(lambda f: None if f is None else masks.keep_maximal(int(m) for m in f))


@F.pandas_udf(T.ArrayType(T.LongType()))
def meet_udf(a: pd.Series, b: pd.Series) -> pd.Series:
    return pd.Series([None if x is None or y is None else masks.meet([int(m) for m in x], [int(m) for m in y]) for x, y in zip(a, b, strict=True)])


@F.pandas_udf(T.ArrayType(T.LongType()))
def fold_udaf(family: pd.Series) -> list:
    """A grouped aggregate: what all families of a group have in common."""
    rows = [[int(m) for m in f] for f in family]
    return masks.fold(rows[1:], rows[0]) if rows else []


@F.udtf(returnType="mask bigint, arity int")
class ExpandInclusions:
    """All masks implied by one mask."""

    def eval(self, mask: int) -> Iterator[tuple[int, int]]:
        for m in masks.expand([mask]) if mask else ():
            yield m, masks.arity(m)


def register_sql(spark: SparkSession, **views: DataFrame) -> None:
    """Register the functions, and frames (coordinates, agreements, families, max_inclusions, ...) as views."""
    spark.udf.register("keep_maximal", keep_maximal_udf)
    spark.udf.register("meet", meet_udf)
    spark.udf.register("fold_families", fold_udaf)
    spark.udtf.register("expand_inclusions", ExpandInclusions)
    for name, body in (("mask_arity", "bit_count(mask)"), ("implied_by", "exists(family, m -> (m & mask) = mask)")):
        inputs = "mask bigint" if name == "mask_arity" else "mask bigint, family array<bigint>"
        kind = "int" if name == "mask_arity" else "boolean"
        spark.sql(f"create or replace temporary function {name}({inputs}) returns {kind} return {body}")
    for name, frame in views.items():
        frame.createOrReplaceTempView(name)
