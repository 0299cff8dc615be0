"""Value positions, coordinates and agreement masks."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.masks import NARROW, UnaryInclusion
from ..sources.tables import token

NULL_MODES = ("strict", "equal", "wildcard")


def value_positions(df: DataFrame, columns: list[str], id_column: str = "id") -> DataFrame:
    """(col, id, value): every value of some columns with its row id, from one scan."""
    return df.select(F.col(id_column).alias("id"), F.explode(F.array(*[F.struct(F.lit(c).alias("col"), token(df, c).alias("value")) for c in columns])).alias("x")).select("x.col", "id", "x.value")


def _long(df: DataFrame, pairs: list[tuple[int, str]], name: str) -> DataFrame:
    return df.select(F.col("id").alias(name), F.explode(F.array(*[F.struct(F.lit(k).alias("u"), token(df, c).alias("value")) for k, c in pairs])).alias("x")).select("x.u", name, "x.value")


def coordinates(left: DataFrame, right: DataFrame, u: list[UnaryInclusion], form: str = "pairs", nulls: str = "strict") -> DataFrame:
    """The row pairs that agree on each unary inclusion; both sides have an id column.

    pairs: (u, i, j).  lists: (u, i, js), js sorted.  classes: (u, value, is, js), one
    row for each shared value, without a product.
    """
    if not u:
        raise ValueError("no unary inclusions")
    a, b = _long(left, [(x.bit, x.lhs) for x in u], "i"), _long(right, [(x.bit, x.rhs) for x in u], "j")
    if form == "classes":
        a = a.where("value is not null").groupBy("u", "value").agg(F.array_sort(F.collect_set("i")).alias("is"))
        b = b.where("value is not null").groupBy("u", "value").agg(F.array_sort(F.collect_set("j")).alias("js"))
        return a.join(b, ["u", "value"])
    if nulls == "equal":
        mark = F.coalesce(F.concat(F.lit("v"), F.col("value")), F.lit("n"))
        a, b = a.withColumn("value", mark), b.withColumn("value", mark)
    pairs = a.where("value is not null").join(b.where("value is not null"), ["u", "value"]).select("u", "i", "j")
    if nulls == "wildcard":
        # a left null agrees with every right row
        pairs = pairs.union(a.where("value is null").select("u", "i").crossJoin(right.select(F.col("id").alias("j"))))
    if form == "pairs":
        return pairs
    if form != "lists":
        raise ValueError(f"unknown form {form}")
    return as_lists(pairs)


def as_lists(pairs: DataFrame) -> DataFrame:
    return pairs.groupBy("u", "i").agg(F.array_sort(F.collect_set("j")).alias("js"))


def as_pairs(lists: DataFrame) -> DataFrame:
    return lists.select("u", "i", F.explode("js").alias("j"))


def classes_as_pairs(classes: DataFrame) -> DataFrame:
    return classes.select("u", F.explode("is").alias("i"), "js").select("u", "i", F.explode("js").alias("j"))


def as_map(lists: DataFrame) -> DataFrame:
    """(u, positions): for each unary inclusion the map from left ids to right ids."""
    return lists.groupBy("u").agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("i", "js")))).alias("positions"))


def coordinate_volumes(left: DataFrame, right: DataFrame, u: list[UnaryInclusion], nulls: str = "strict") -> dict[int, int]:
    """How many coordinates each unary inclusion has, by its bit, from counts of values only."""
    a = _long(left, [(x.bit, x.lhs) for x in u], "i").groupBy("u", "value").agg(F.count("*").alias("n"))
    b = _long(right, [(x.bit, x.rhs) for x in u], "j").groupBy("u", "value").agg(F.count("*").alias("m"))
    same = a["value"].eqNullSafe(b["value"]) if nulls == "equal" else a["value"] == b["value"]
    out = {r[0]: int(r[1]) for r in a.join(b, (a["u"] == b["u"]) & same).groupBy(a["u"]).agg(F.sum(F.col("n").cast("double") * F.col("m"))).collect()}
    if nulls == "wildcard":
        rows = right.count()
        for r in a.where("value is null").groupBy("u").agg(F.sum("n")).collect():
            out[r[0]] = out.get(r[0], 0) + r[1] * rows
    return out


def coordinate_volume(left: DataFrame, right: DataFrame, u: list[UnaryInclusion], nulls: str = "strict") -> int:
    """How many coordinates there are, from counts of values only."""
    return sum(coordinate_volumes(left, right, u, nulls).values())


def agreement_masks(pairs: DataFrame, n: int) -> DataFrame:
    """(i, j, mask): for each row pair, all unary inclusions it agrees on; an array of words if there are more than 63."""
    if n <= NARROW:
        return pairs.groupBy("i", "j").agg(F.bit_or(F.expr("shiftleft(1L, u)")).alias("mask"))
    words = [F.bit_or(F.expr(f"case when u div {NARROW} = {k} then shiftleft(1L, u % {NARROW}) else 0L end")) for k in range(-(-n // NARROW))]
    return pairs.groupBy("i", "j").agg(F.array(*words).alias("mask"))
