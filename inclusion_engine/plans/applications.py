"""What inclusions are used for: foreign keys, join paths, integrity, query rewriting, redundant columns."""

from __future__ import annotations

from collections.abc import Mapping

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import masks
from ..operators.validate import is_valid, violations
from .miner import MiningResult


def is_unique(df: DataFrame, columns: list[str]) -> bool:
    """Whether no two rows share their non-null values of these columns."""
    return not df.dropna(subset=columns).groupBy(*columns).agg(F.count("*").alias("n")).where("n > 1").take(1)


def foreign_keys(result: MiningResult, right: DataFrame, minimal: bool = False) -> list[tuple[list[str], list[str]]]:
    """Maximal inclusions (``minimal``: their smallest subsets) whose right side identifies a row."""
    known: dict[tuple[str, ...], bool] = {}

    def unique(mask: int) -> bool:
        key = tuple(dict.fromkeys(masks.rhs_columns(mask, result.unary)))
        if key not in known:
            known[key] = is_unique(right, list(key))
        return known[key]

    if not minimal:
        found = [m for m in result.masks if unique(m)]
    else:
        found = []
        for m in sorted(masks.expand(result.masks), key=lambda m: (masks.arity(m), m)):
            if not any(masks.subset(f, m) for f in found) and unique(m):
                found.append(m)
    return [(masks.lhs_columns(m, result.unary), masks.rhs_columns(m, result.unary)) for m in sorted(found)]


def join_paths(inclusions: DataFrame, start: str, goal: str, hops: int = 3) -> DataFrame:
    """(path, steps): ways from one table to another along inclusions, at most ``hops`` long, without a table twice."""
    edges = inclusions.select(F.col("left").alias("f"), F.col("right").alias("t"), "text").where("f <> t").distinct()
    paths = edges.where(F.col("f") == start).select(F.array("f", "t").alias("tables"), F.array("text").alias("path"))
    out = paths
    for _ in range(hops - 1):
        paths = paths.where(F.element_at("tables", -1) != goal).join(edges, F.element_at("tables", -1) == F.col("f")).where(~F.array_contains("tables", F.col("t"))).select(F.concat("tables", F.array("t")).alias("tables"), F.concat("path", F.array("text")).alias("path"))
        out = out.union(paths)
    return out.where(F.element_at("tables", -1) == goal).select("path", F.size("path").alias("steps"))


def check_integrity(left: DataFrame, right: DataFrame, declared: list[tuple[list[str], list[str]]], nulls: str = "strict") -> DataFrame:
    """(declared, violating): every distinct value vector that breaks a declared inclusion."""
    out = None
    for x, y in declared:
        bad = violations(left, right, x, y, nulls)
        part = bad.select(F.lit(f"R[{','.join(x)}] ⊆ S[{','.join(y)}]").alias("declared"), F.concat_ws("|", *[F.coalesce(F.col(c).cast("string"), F.lit("⊥")) for c in bad.columns]).alias("violating"))
        out = part if out is None else out.union(part)
    return out


def drop_redundant_semi_join(left: DataFrame, right: DataFrame, x: list[str], y: list[str], known: MiningResult | None = None) -> DataFrame:
    """``left`` semi-joined with ``right``, without the join where an inclusion makes it do nothing."""
    if known is not None:
        where = {(u.lhs, u.rhs): u.bit for u in known.unary}
        wanted = [where.get(pair) for pair in zip(x, y, strict=True)]
        valid = None not in wanted and masks.implied_by(masks.mask_of(wanted), known.masks)
    else:
        valid = is_valid(left, right, x, y)
    if valid:
        return left
    keys, cond = _keys(left, right, x, y)
    return left.join(keys, cond, "left_semi")


def drop_redundant_join(left: DataFrame, right: DataFrame, x: list[str], y: list[str], known: MiningResult | None = None) -> DataFrame:
    """The left columns of an inner join; the join goes where the inclusion holds and its right side identifies a row."""
    if is_unique(right, y):
        return drop_redundant_semi_join(left, right, x, y, known)
    keys, cond = _keys(left, right, x, y)
    return left.join(keys, cond).select(*left.columns)


def _keys(left: DataFrame, right: DataFrame, x: list[str], y: list[str]) -> tuple[DataFrame, Column]:
    """The right key columns under names of their own, and the join condition."""
    keys = right.select(*[F.col(c).alias(f"_k{i}") for i, c in enumerate(y)])
    cond = F.col(f"`{x[0]}`") == F.col("_k0")
    for i, c in enumerate(x[1:], 1):
        cond = cond & (F.col(f"`{c}`") == F.col(f"_k{i}"))
    return keys, cond


def redundant_columns(result: MiningResult, right: DataFrame) -> Mapping[str, list[str]]:
    """Left columns that a key reference already tells: for each inclusion with a key on its right, the columns beside the smallest key."""
    out: dict[str, list[str]] = {}
    for m in result.masks:
        for k in sorted(masks.expand([m]), key=lambda s: (masks.arity(s), s)):
            if is_unique(right, list(dict.fromkeys(masks.rhs_columns(k, result.unary)))):
                rest = masks.lhs_columns(m & ~k, result.unary)
                if rest:
                    out[masks.text_of(k, result.unary)] = rest
                break
    return out
