"""Nested values, nulls and many members: all strategies and baselines equal brute force over Python values."""

import datetime
import random

import pytest
from pyspark.sql import Row

from inclusion_engine.functions import masks
from inclusion_engine.functions.masks import unary
from inclusion_engine.plans.baselines.hyperclique import hyperclique
from inclusion_engine.plans.baselines.levelwise import levelwise
from inclusion_engine.plans.baselines.traversal import minimal_traversal
from inclusion_engine.plans.ledger import Ledger
from inclusion_engine.plans.miner import max_inclusions
from inclusion_engine.sources.tables import canonical, token

STRATEGIES = ("pairs", "distinct", "repository", "refine")
T0 = datetime.datetime(2024, 1, 1)
KINDS = {
    "array<string>": [None, [], ["a, b"], ["a", "b"], ["a", None], [None]],
    "struct<p:int,q:string>": [None, (1, "x"), (1, None), (None, None), (2, "x, y")],
    "map<string,double>": [None, {}, {"a": 1.0}, {"a": 0.0}, {"a": None}, {"b": 1.0, "a": 0.0}],
    "binary": [None, b"", b"\x00", b"\x00\x01"],
    "array<timestamp_ntz>": [None, [T0], [T0 + datetime.timedelta(microseconds=1)], [T0, None]],
    "array<struct<m:array<int>>>": [None, [([1],)], [([1, None],)], [(None,)], [None]],
    "double": [None, 0.0, -0.0, float("nan"), 1.5],
}


def plain(v):
    """Values as the engine compares them: -0.0 is 0.0, NaN is itself, fields go by place."""
    if isinstance(v, float):
        return "nan" if v != v else v + 0.0
    if isinstance(v, dict):
        return ("map", *sorted((k, repr(plain(x))) for k, x in v.items()))
    if isinstance(v, list | tuple | Row):
        return tuple(plain(x) for x in v)
    if isinstance(v, bytes | bytearray):
        return bytes(v)
    return v


def brute(left, right, n, nulls):
    same = {"strict": lambda a, b: a is not None and a == b, "equal": lambda a, b: a == b, "wildcard": lambda a, b: a is None or a == b}[nulls]
    families = [{sum(1 << k for k in range(n) if same(plain(x[k]), plain(y[k]))) for y in right} for x in left]
    return sorted(masks.fold(([*f] for f in families), [(1 << n) - 1], early_exit=False))


def tables(spark, rng, kinds, rows, other):
    make = lambda n: [tuple(rng.choice(KINDS[k]) for k in kinds) for _ in range(n)]
    left, right = make(rows), make(other)
    frame = lambda data, c: spark.createDataFrame(data, ", ".join(f"{c}{k} {t}" for k, t in enumerate(kinds)))
    return left, right, frame(left, "a"), frame(right, "b"), unary([(f"a{k}", f"b{k}") for k in range(len(kinds))])


@pytest.mark.parametrize("nulls", ["strict", "equal", "wildcard"])
def test_strategies_agree_on_nested_values(spark, nulls):
    rng = random.Random(nulls)
    left, right, a, b, u = tables(spark, rng, list(KINDS)[:5], 9, 40)
    expected = brute(left, right, len(u), nulls)
    for strategy in STRATEGIES:
        assert max_inclusions(a, b, u, strategy, nulls=nulls).masks == expected, strategy
    assert levelwise(a, b, u, nulls=nulls).masks == masks.keep_maximal([*expected, *(1 << k for k in range(len(u)))])


def test_more_than_six_members_of_nested_values(spark):
    # every projection on six of eight columns holds, none on more: text of arrays alone would call more of them equal
    n = 8
    left = [tuple(["a, b"] for _ in range(n))]
    right = [tuple(["a", "b"] if k in gone else ["a, b"] for k in range(n)) for gone in ((i, j) for i in range(n) for j in range(i))]
    frame = lambda data, c: spark.createDataFrame(data, ", ".join(f"{c}{k} array<string>" for k in range(n)))
    a, b, u = frame(left, "a"), frame(right, "b"), unary([(f"a{k}", f"b{k}") for k in range(n)])
    expected = brute(left, right, n, "strict")
    assert len(expected) == 28
    assert max_inclusions(a, b, u, "refine").masks == max_inclusions(a, b, u, "distinct").masks == expected
    for method in (hyperclique, minimal_traversal):
        assert method(a, b, u).masks == expected


def test_null_nested_values_are_null(spark):
    rows = [(1, None), (2, [1.0])]
    df = spark.createDataFrame(rows, "k int, v array<double>")
    u = unary([("k", "k"), ("v", "v")])
    assert [r[0] for r in df.select(token(df, "v")).collect()][0] is None
    for strategy in STRATEGIES:
        assert max_inclusions(df, df, u, strategy).masks == [1], strategy
        assert max_inclusions(df, df, u, strategy, nulls="equal").masks == [3], strategy


def test_structs_go_by_place(spark):
    a = spark.createDataFrame([((1, "x"),)], "s struct<p:int,q:string>")
    b = spark.createDataFrame([((1, "x"),)], "t struct<other:bigint,name:string>")
    u = unary([("s", "t")])
    for strategy in STRATEGIES:
        assert max_inclusions(a, b, u, strategy).masks == [1], strategy
    assert a.select(canonical(a, "s").alias("c")).schema == b.select(canonical(b, "t").alias("c")).schema


@pytest.mark.parametrize("strategy", STRATEGIES)
def test_pruning_and_early_exit_cost_less_and_change_nothing(spark, strategy):
    # columns 3 and 4 agree with no right row: they are dropped, and the rows that are all alike are skipped
    left = [(str(i % 3), str(i % 2), "z", "q", "w") for i in range(300)]
    right = [(str(i % 3), str(i % 2), "z", None, None) for i in range(6)]
    names = [f"a{k} string" for k in range(5)]
    a, b = spark.createDataFrame([(*x, str(k)) for k, x in enumerate(left)], ", ".join([*names, "n string"])), spark.createDataFrame([(*x, None) for x in right], ", ".join([*names, "n string"]))
    u = unary([(c, c) for c in a.columns])
    seen = {}
    for prune in (True, False):
        for early in (True, False):
            ledger = Ledger()
            assert max_inclusions(a, b, u, strategy, prune=prune, early_exit=early, ledger=ledger).masks == [7]
            seen[prune, early] = ledger
    assert seen[True, True].details[-1]["columns"] < seen[False, True].details[-1]["columns"]
    if strategy != "refine":
        assert seen[True, True].rows_folded < seen[True, False].rows_folded
        assert seen[True, True].coordinates == seen[False, False].coordinates > 0
    if strategy == "repository":
        assert seen[True, True].list_reads == 2 * len(u)
