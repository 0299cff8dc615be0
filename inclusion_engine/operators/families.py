"""Row families and their fold."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import columns, masks

LEAVES = 64
#: Up to so many members of a running result, families that cover them all are found by one expression.
COVERED = 64


def row_families(agreements: DataFrame, ids: DataFrame, wide: bool = False) -> DataFrame:
    """(i, family): the maximal agreement masks of each left row; rows that agree with nothing have an empty family."""
    sets = agreements.select("i", "mask").distinct().groupBy("i").agg(F.collect_set("mask").alias("family"))
    empty = F.array().cast("array<array<bigint>>" if wide else "array<bigint>")
    family = F.coalesce("family", empty)
    return ids.select(F.col("id").alias("i")).join(sets, "i", "left").select("i", (family if wide else columns.keep_maximal(family)).alias("family"))


def _read(family, wide: bool) -> list[int]:
    return [masks.from_words(m) if wide else int(m) for m in family]


def _partial(n: int, wide: bool, budget: int | None, start: list[int], early_exit: bool):
    def run(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        out, folded = start, 0
        for part in parts:
            folded += int(part["rows"].sum())
            out = masks.fold((_read(f, wide) for f in part["family"]), out, budget, early_exit)
        if folded:
            yield pd.DataFrame({"family": [[masks.words_of(m, n) for m in out] if wide else out], "rows": [folded]})

    return run


def fold(families: DataFrame, n: int, wide: bool = False, budget: int | None = None, start: list[int] | None = None, early_exit: bool = True) -> list[int]:
    """The maximal masks common to all families (and ``start``), by a tree: each partition folds its distinct families, then few tasks fold these."""
    return fold_counted(families, n, wide, budget, start, early_exit)[0]


def fold_counted(families: DataFrame, n: int, wide: bool = False, budget: int | None = None, start: list[int] | None = None, early_exit: bool = True) -> tuple[list[int], int]:
    """The fold, and how many distinct families went into it: with ``early_exit``, those that cover all of ``start`` go before they are shuffled."""
    start = [(1 << n) - 1] if start is None else start
    rows = families.select("family")
    if early_exit and not wide and start:
        covers = F.lit(True)
        if len(start) <= COVERED:
            for m in start:
                covers = covers & columns.implied_by(F.lit(m).cast("long"), "family")
            rows = rows.where(~covers)
    kind = ("family array<array<bigint>>" if wide else "family array<bigint>") + ", rows long"
    step = _partial(n, wide, budget, start, early_exit)
    level = rows.distinct().withColumn("rows", F.lit(1).cast("long")).mapInPandas(step, kind)
    width = int(families.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    while width > LEAVES:
        width = max(LEAVES, int(width**0.5))
        level = level.repartition(width).mapInPandas(step, kind)
    parts = level.collect()  # at most LEAVES or the number of shuffle partitions
    return masks.fold((_read(r.family, wide) for r in parts), start, budget), sum(r.rows for r in parts)


def fold_groups(families: DataFrame, keys: list[str], n: int) -> DataFrame:
    """(keys..., family): the fold inside each group."""
    schema = ", ".join(f"`{k}` {dict(families.dtypes)[k]}" for k in keys) + ", family array<bigint>"

    def run(key: tuple, part: pd.DataFrame) -> pd.DataFrame:
        out = masks.fold((_read(f, False) for f in part["family"]), [(1 << n) - 1])
        return pd.DataFrame([[*key, out]], columns=[*keys, "family"])

    return families.select(*keys, "family").distinct().groupBy(*keys).applyInPandas(run, schema)


def fold_in_order(families: DataFrame, n: int) -> list[tuple[int | None, list[int]]]:
    """(row id, result for the rows before it) in order of row ids, then (None, final result); one row at a time on the driver."""
    rows = families.orderBy("i").toLocalIterator()
    ids: list[int] = []

    def each() -> Iterator[list[int]]:
        for r in rows:
            ids.append(r.i)
            yield _read(r.family, False)

    steps = list(masks.fold_steps(each(), [(1 << n) - 1]))
    return list(zip([*ids, None], steps, strict=True))
