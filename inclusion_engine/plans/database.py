"""Mining all ordered pairs of a database, and statistics of the results."""

from __future__ import annotations

from collections.abc import Mapping
from concurrent.futures import ThreadPoolExecutor

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import masks
from ..operators.unary import discover_unary_database
from .miner import MiningResult, max_inclusions

STATS = "left string, right string, n_unary int, n_maximal int, n_max int, n_max_count int, n_min int, n_min_count int"


def discover_database(tables: Mapping[str, DataFrame], min_unary: int = 2, min_arity: int = 1, min_best_arity: int = 1, nulls: str = "strict", threads: int = 8, strategy: str = "refine") -> dict[tuple[str, str], MiningResult]:
    """The results of all pairs with at least ``min_unary`` unary inclusions whose best one has at least ``min_best_arity`` columns.

    Unary inclusions of all columns come from one pass; pairs are then mined side by side.
    """
    found = {k: u for k, u in discover_unary_database(tables, nulls).items() if len(u) >= min_unary}

    def mine(pair: tuple[str, str]) -> MiningResult:
        if len(found[pair]) == 1 and min_arity <= 1:
            return MiningResult(found[pair], [1])  # the one inclusion, already known to hold
        return max_inclusions(tables[pair[0]], tables[pair[1]], found[pair], strategy, min_arity, nulls, same=pair[0] == pair[1])

    with ThreadPoolExecutor(threads) as pool:
        results = dict(zip(found, pool.map(mine, found), strict=True))
    return {k: r for k, r in results.items() if max((masks.arity(m) for m in r.masks), default=0) >= min_best_arity}


def stats_frame(spark: SparkSession, results: Mapping[tuple[str, str], MiningResult]) -> DataFrame:
    return spark.createDataFrame([(*k, *r.stats().values()) for k, r in sorted(results.items())], STATS)


def inclusions_frame(spark: SparkSession, results: Mapping[tuple[str, str], MiningResult]) -> DataFrame:
    """(left, right, arity, lhs, rhs, text) of all results."""
    rows = [(*k, a, lhs, rhs, text) for k, r in sorted(results.items()) for _, a, lhs, rhs, text in r.rows()]
    return spark.createDataFrame(rows, "left string, right string, arity int, lhs array<string>, rhs array<string>, text string")


def stats_cube(inclusions: DataFrame, kind: str = "cube") -> DataFrame:
    """Numbers of inclusions by left table, right table and arity, with totals: cube, rollup or grouping sets."""
    if kind == "grouping_sets":
        sets = [[F.col("left")], [F.col("right")], [F.col("arity")], []]
        return inclusions.groupingSets(sets, "left", "right", "arity").agg(F.count("*").alias("n"))
    return getattr(inclusions, kind)("left", "right", "arity").agg(F.count("*").alias("n"))


def top_inclusions(inclusions: DataFrame, k: int, per: tuple[str, ...] = ("left", "right")) -> DataFrame:
    """The k longest inclusions of each group; ties go to the text that sorts first."""
    w = Window.partitionBy(*per).orderBy(F.desc("arity"), "text")
    return inclusions.withColumn("place", F.row_number().over(w)).where(F.col("place") <= k)


def diff_results(a: DataFrame, b: DataFrame) -> DataFrame:
    """Rows of one result that the other lacks, with multiplicity; empty if they agree."""
    return a.exceptAll(b).withColumn("side", F.lit("a")).unionByName(b.exceptAll(a).withColumn("side", F.lit("b")))


def to_json(inclusions: DataFrame, path: str) -> None:
    inclusions.write.mode("overwrite").json(path)


def from_json(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema("left string, right string, arity int, lhs array<string>, rhs array<string>, text string").json(path)
