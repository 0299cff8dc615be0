"""Many masks are tested from a plan of bounded size: each violator comes to the driver once, and every violated mask is found."""

import itertools
import random

import pytest
from pyspark.sql.classic.dataframe import DataFrame

from inclusion_engine.functions import masks
from inclusion_engine.plans.sides import Sides


@pytest.mark.parametrize("nulls", ["strict", "equal"])
def test_many_masks(spark, monkeypatch, nulls):
    draw = random.Random(3)
    n = 9
    names = [f"c{k}" for k in range(n)]
    row = lambda values: tuple(draw.choice(values) for _ in names)
    right = [row([None, "a", "b", "c"]) for _ in range(500)]
    left = [row(["a", "b", "c"] if nulls == "strict" else [None, "a", "b", "c"]) for _ in range(120)]
    schema = ", ".join(f"{c} string" for c in names)
    u = masks.unary((c, c) for c in names)
    sides = Sides(spark.createDataFrame(left, schema), spark.createDataFrame(right, schema), u, nulls).stored()
    asked = [masks.mask_of(c) for k in range(1, n + 1) for c in itertools.combinations(range(n), k)]
    cut = lambda r, m: tuple(r[k] for k in masks.bits(m))
    violated = {}
    for at, m in enumerate(asked):
        held = {cut(r, m) for r in right if nulls == "equal" or None not in cut(r, m)}
        if bad := {r for r in left if cut(r, m) not in held}:
            violated[at] = bad
    sizes, collect = [], DataFrame.collect
    monkeypatch.setattr(DataFrame, "collect", lambda df: sizes.append(len(df._jdf.queryExecution().analyzed().toString())) or collect(df))
    rows, bad = sides.violators_of(asked, 16)
    assert 0 < len(violated) < len(asked) and bad == set(violated)
    found = [tuple(r) for r in rows]
    assert len(found) == len(set(found)) and set(found) <= set(left)
    assert all(some & set(found) for some in violated.values())
    assert max(sizes) < 20_000
    sides.forget()


def test_codes_follow_the_columns(spark):
    """Sides of fewer columns have codes of their own."""
    rows = spark.createDataFrame([(k % 3, k % 5, k % 2) for k in range(30)], "a int, b int, c int")
    u = masks.unary((c, c) for c in "abc")
    sides = Sides(rows, rows.where("a < 2 or b > 1"), u).stored()
    assert sides.invalid([3, 7]) == {0, 1}
    fewer = sides.narrowed(5)
    assert fewer.invalid([1, 5]) == set() and sides.codes is None
    fewer.forget()
