"""Discovery of unary inclusions."""

from __future__ import annotations

from collections.abc import Iterable, Mapping

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.masks import UnaryInclusion
from ..sources.tables import families, token
from .validate import is_valid


def scalar_columns(df: DataFrame) -> list[str]:
    return [c for c, f in families(df).items() if not f.startswith(("array", "map", "struct", "variant"))]


def column_pairs(tables: Mapping[str, DataFrame], columns: Mapping[str, list[str]] | None = None) -> tuple[list[tuple[str, str, str]], dict[tuple[int, int], int], dict[int, tuple[int, bool, bool]]]:
    """One pass over all tables: the columns (table, column, family); how many values each two of them share; and each column's (distinct values, has nulls, has rows).

    What comes to the driver is at most two rows for each pair of columns.
    """
    names: list[tuple[str, str, str]] = []
    rows = None
    for t, df in tables.items():
        kinds = families(df)
        mine = (columns or {}).get(t) or scalar_columns(df)
        first = len(names)
        names += [(t, c, kinds[c]) for c in mine]
        items = F.array(*[F.struct(F.lit(first + k).alias("c"), F.lit(kinds[c]).alias("f"), token(df, c).alias("v")) for k, c in enumerate(mine)])
        part = df.select(F.explode(items).alias("x")).select("x.c", "x.f", "x.v").distinct()
        rows = part if rows is None else rows.union(part)
    # values that the same columns hold are one row with their number
    sets = rows.groupBy("f", "v").agg(F.array_sort(F.collect_set("c")).alias("cs")).groupBy("cs", F.col("v").isNull().alias("null")).agg(F.count("*").alias("n"))
    pairs = sets.select("cs", "null", "n", F.explode("cs").alias("a")).select("a", F.explode("cs").alias("b"), "null", "n").groupBy("a", "b", "null").agg(F.sum("n").alias("n"))
    shared: dict[tuple[int, int], int] = {}
    stats = {k: (0, False, False) for k in range(len(names))}
    for r in pairs.collect():
        if r.a == r.b:
            n, null, _ = stats[r.a]
            stats[r.a] = (n + (0 if r.null else r.n), null or r.null, True)
        if not r.null:
            shared[r.a, r.b] = r.n
    return names, shared, stats


def pair_inclusions(names: list[tuple[str, str, str]], shared: Mapping[tuple[int, int], int], stats: Mapping[int, tuple[int, bool, bool]], nulls: str = "strict") -> list[tuple[int, int]]:
    """All (left column, right column) of one family, not the same column, that are included."""
    out = []
    for a, (_, _, fa) in enumerate(names):
        for b, (_, _, fb) in enumerate(names):
            if a == b or fa != fb:
                continue
            n, null, _ = stats[a]
            ok = shared.get((a, b), 0) == n
            if null and nulls == "strict":
                ok = False
            elif null and nulls == "equal":
                ok = ok and stats[b][1]
            if n == 0 and null and nulls == "wildcard":
                ok = True
            if stats[a][2] and not stats[b][2]:
                ok = False
            if ok:
                out.append((a, b))
    return out


def discover_unary(left: DataFrame, right: DataFrame, method: str = "inverted", nulls: str = "strict", same: bool = False) -> list[UnaryInclusion]:
    """The valid unary inclusions of a pair of tables; ``same``: one table with itself, without the identities."""
    if method == "inverted":
        tables = {"R": left} if same else {"R": left, "S": right}
        names, shared, stats = column_pairs(tables)
        found = [(names[a], names[b]) for a, b in pair_inclusions(names, shared, stats, nulls)]
        pairs = sorted((a[1], b[1], a[2]) for a, b in found if a[0] == "R" and b[0] == ("R" if same else "S"))
    elif method == "antijoin":
        kinds, others = families(left), families(right)
        pairs = sorted((a, b, kinds[a]) for a in scalar_columns(left) for b in scalar_columns(right) if kinds[a] == others[b] and not (same and a == b) and is_valid(left, right, [a], [b], nulls))
    else:
        raise ValueError(f"unknown method {method}")
    return [UnaryInclusion(k, a, b, f) for k, (a, b, f) in enumerate(pairs)]


def valid_among(left: DataFrame, right: DataFrame, given: Iterable[UnaryInclusion], nulls: str = "strict") -> list[UnaryInclusion]:
    """Those of the given unary inclusions that hold, with bits in their order; only their columns are read."""
    given = list(given)
    if not given:
        return []
    names, shared, stats = column_pairs({"R": left, "S": right}, {"R": list(dict.fromkeys(x.lhs for x in given)), "S": list(dict.fromkeys(x.rhs for x in given))})
    holds = {(names[a][:2], names[b][:2]) for a, b in pair_inclusions(names, shared, stats, nulls)}
    kept = [x for x in given if (("R", x.lhs), ("S", x.rhs)) in holds]
    return [UnaryInclusion(k, x.lhs, x.rhs, x.family) for k, x in enumerate(kept)]


def discover_unary_database(tables: Mapping[str, DataFrame], nulls: str = "strict") -> dict[tuple[str, str], list[UnaryInclusion]]:
    """The unary inclusions of every ordered pair of tables, from one pass over all columns."""
    names, shared, stats = column_pairs(tables)
    by: dict[tuple[str, str], list[tuple[str, str, str]]] = {}
    for a, b in pair_inclusions(names, shared, stats, nulls):
        (ta, ca, f), (tb, cb, _) = names[a], names[b]
        by.setdefault((ta, tb), []).append((ca, cb, f))
    return {k: [UnaryInclusion(i, a, b, f) for i, (a, b, f) in enumerate(sorted(v))] for k, v in sorted(by.items())}
