"""Validity of declared inclusions, and the rows that violate them."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..sources.tables import canonical


def _sides(left: DataFrame, right: DataFrame, x: list[str], y: list[str]) -> tuple[DataFrame, DataFrame]:
    a = left.select(*[canonical(left, c).alias(f"x{k}") for k, c in enumerate(x)]).distinct()
    b = right.select(*[canonical(right, c).alias(f"y{k}") for k, c in enumerate(y)]).distinct()
    return a, b


def _all(terms: list[Column]) -> Column:
    out = terms[0]
    for t in terms[1:]:
        out = out & t
    return out


def violations(left: DataFrame, right: DataFrame, x: list[str], y: list[str], nulls: str = "strict") -> DataFrame:
    """The distinct left value vectors (x0, x1, ...) that no right row holds.

    nulls: strict (a left null violates), equal (null is a value), wildcard (left
    nulls match anything), simple (a row with a null satisfies; not downward closed).
    """
    a, b = _sides(left, right, x, y)
    n = len(x)
    some_null = F.lit(False)
    for k in range(n):
        some_null = some_null | F.col(f"x{k}").isNull()
    if nulls == "equal":
        return a.join(b, _all([a[f"x{k}"].eqNullSafe(b[f"y{k}"]) for k in range(n)]), "left_anti")
    if nulls in ("strict", "simple"):
        rows = a if nulls == "strict" else a.where(~some_null)
        return rows.join(b, _all([rows[f"x{k}"] == b[f"y{k}"] for k in range(n)]), "left_anti")
    if nulls != "wildcard":
        raise ValueError(f"unknown null mode {nulls}")
    # one equi-join for each pattern of nulls that occurs; at most 2 ** n of them
    pattern = F.lit(0)
    for k in range(n):
        pattern = pattern + F.when(F.col(f"x{k}").isNull(), 1 << k).otherwise(0)
    a = a.withColumn("pattern", pattern)
    out = None
    for (p,) in a.select("pattern").distinct().collect():
        rows, keys = a.where(F.col("pattern") == p).drop("pattern"), [k for k in range(n) if not p >> k & 1]
        part = rows.join(b, _all([rows[f"x{k}"] == b[f"y{k}"] for k in keys]), "left_anti") if keys else rows.join(b.select(F.lit(1).alias("one")).limit(1), F.lit(True), "left_anti")
        out = part if out is None else out.union(part)
    return a.drop("pattern") if out is None else out


def is_valid(left: DataFrame, right: DataFrame, x: list[str], y: list[str], nulls: str = "strict") -> bool:
    return not violations(left, right, x, y, nulls).take(1)


def validate(left: DataFrame, right: DataFrame, x: list[str], y: list[str], form: str = "anti", nulls: str = "strict") -> bool:
    """The validation query in one of three forms: anti join, EXCEPT, outer join with a null test."""
    if form == "anti":
        return is_valid(left, right, x, y, nulls)
    a, b = _sides(left, right, x, y)
    names = [f"x{k}" for k in range(len(x))]
    if nulls == "strict":
        if a.where(" or ".join(f"{c} is null" for c in names)).take(1):
            return False
        b = b.dropna()
    elif nulls != "equal":
        raise ValueError(f"form {form} takes nulls strict or equal")
    if form == "except":
        return not a.subtract(b.toDF(*names)).take(1)
    if form == "outer":
        on = _all([a[f"x{k}"].eqNullSafe(b[f"y{k}"]) for k in range(len(x))])
        return not a.join(b.withColumn("found", F.lit(1)), on, "left").where("found is null").take(1)
    raise ValueError(f"unknown form {form}")


def violation_share(left: DataFrame, right: DataFrame, x: list[str], y: list[str], nulls: str = "strict") -> float:
    """Violating rows over rows, with multiplicity."""
    bad = violations(left, right, x, y, nulls).withColumn("bad", F.lit(1))
    rows = left.select(*[canonical(left, c).alias(f"r{k}") for k, c in enumerate(x)])
    joined = rows.join(bad, _all([rows[f"r{k}"].eqNullSafe(bad[f"x{k}"]) for k in range(len(x))]), "left")
    r = joined.agg(F.count("*").alias("n"), F.count_if(F.col("bad").isNotNull()).alias("v")).first()
    return r.v / r.n if r.n else 0.0
