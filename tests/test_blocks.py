"""Coordinate strategies by classes of rows; unary inclusions fixed by a query; masks validated in one plan."""

import random
import time

import pytest

from inclusion_engine.functions.masks import unary
from inclusion_engine.operators import blocks
from inclusion_engine.operators import coordinates as co
from inclusion_engine.operators import families as fam
from inclusion_engine.operators.unary import valid_among
from inclusion_engine.plans.baselines.brute import brute_force
from inclusion_engine.plans.ledger import Ledger
from inclusion_engine.plans.miner import max_inclusions
from inclusion_engine.plans.sides import Sides


def tables(spark, nulls, rows=60, others=400, seed=1):
    rng = random.Random(seed)
    value = lambda n: None if rng.random() < nulls else rng.randrange(n)
    left = [(k, value(3), value(4), str(value(3))) for k in range(rows)]
    right = [(k + 5, value(3), value(4), str(value(3)), value(rows)) for k in range(others)]
    pairs = [("k", "k2"), ("a", "a2"), ("b", "b2"), ("c", "c2"), ("a", "b2"), ("k", "e2")]
    return spark.createDataFrame(left, "k int, a int, b int, c string"), spark.createDataFrame(right, "k2 long, a2 int, b2 long, c2 string, e2 int"), unary(pairs)


@pytest.mark.parametrize("nulls", ["strict", "equal", "wildcard"])
def test_classes_give_the_families_of_coordinates(spark, nulls, monkeypatch):
    monkeypatch.setattr(blocks, "RIGHT_BLOCK", 7)
    monkeypatch.setattr(blocks, "ROWS", 3)
    left, right, u = tables(spark, 0.1)
    a, b = left.withColumn("id", left.k.cast("long")), right.withColumn("id", right.k2)
    a, b = spark.createDataFrame([(*r[:4], i) for i, r in enumerate(a.collect())], "k int, a int, b int, c string, id long"), b
    volumes = co.coordinate_volumes(a, b, u, nulls)
    got = {r.i: r.family for r in blocks.families_of_rows(a, b, u, len(u), volumes, nulls).collect()}
    expected = fam.row_families(co.agreement_masks(co.coordinates(a, b, u, nulls=nulls), len(u)), a).collect()
    assert got == {r.i: r.family for r in expected} and len(got) == 60
    assert max(volumes.values()) > blocks.MANY * 460 > min(volumes.values())


def test_masks_of_many_bits():
    left, right = [["x", "y"]] * 20, [["x", "z", None]] * 20
    assert blocks.block_families([*map(_values, left)], [*map(_values, right)], list(range(20)), "strict") == [[2**20 - 1], []]


def _values(x):
    import numpy as np

    return np.array(x, dtype=object)


def test_strategies_without_a_product(spark):
    """300 by 6000 rows of three values: a coordinate for each pair that agrees would be millions of rows."""
    left, right, u = tables(spark, 0.0, 300, 6000)
    expected = brute_force(left, right, u)
    for strategy in ("distinct", "repository"):
        ledger = Ledger()
        assert max_inclusions(left, right, u, strategy, ledger=ledger).masks == expected
        assert ledger.coordinates > 1_000_000
    plan = blocks.families_of_rows(left.withColumn("id", left.k.cast("long")), right.withColumn("id", right.k2), u[1:4], 4, {1: 10**9, 2: 10**9, 3: 10**9})
    assert "SortMergeJoin [u" not in plan._jdf.queryExecution().executedPlan().toString()


def test_pairs_named_by_a_query(spark, tmp_path):
    """n_chars within doc_id holds on a larger table, and is none of the pairs of the query."""
    from inclusion_engine import queries as q

    spark.createDataFrame([(k, f"t{k}", "en", "web", 20 + k % 7) for k in range(100)], "doc_id long, text string, lang string, source string, n_chars long").write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(k, k % 2, 0) for k in range(50)], "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    shown = {"R[doc_id,lang,n_chars,source] ⊆ S[doc_id,lang,n_chars,source]", "R[lang,quality,source] ⊆ S[lang,doc_id,source]", "R[lang,source,toxic] ⊆ S[lang,source,doc_id]"}
    for name in ("max_labels_documents", "levelwise_labels_documents"):
        assert {r.text for r in q.QUERIES[name](spark, str(tmp_path)).collect()} == shown
    left, right = spark.createDataFrame([(1, None)], "a int, b int"), spark.createDataFrame([(1, 2)], "a int, b int")
    assert valid_among(left, right, unary([("b", "b"), ("a", "a"), ("a", "b")])) == unary([("a", "a")])


@pytest.mark.parametrize("nulls", ["strict", "equal"])
def test_invalid_masks(spark, nulls):
    left, right, u = tables(spark, 0.05, seed=4)
    sides = Sides(left, right, u, nulls)
    every = list(range(1, 1 << len(u)))
    bad = {k for k, m in enumerate(every) if sides.violators(m).take(1)}
    began = time.perf_counter()
    assert sides.invalid(every) == bad and time.perf_counter() - began < 60


def test_maximal_masks_come_to_the_driver(spark):
    """Of 2 ** 10 masks of a vector only the maximal ones."""
    rng = random.Random(2)
    names = [f"c{k}" for k in range(10)]
    rows = spark.createDataFrame([tuple(rng.randrange(2) for _ in names) for _ in range(3000)] + [(0,) * 10], ", ".join(f"{c} int" for c in names))
    sides = Sides(rows, rows, unary((c, c) for c in names))
    assert sides.families_of([(0,) * 10, (7,) * 10], 1023) == [[1023], []]


def test_large_sides_are_read_as_they_are(spark, monkeypatch):
    """A near miss whose copies are neither reduced nor written, tested mask by mask."""
    from inclusion_engine import workloads as w
    from inclusion_engine.plans import sides as s
    from inclusion_engine.plans.baselines.levelwise import levelwise

    monkeypatch.setattr(s, "LARGE", 100)
    x = w.near_miss(spark, "/root/testdata/sf0.001", 4)
    sides = s.Sides(x.left, x.right, x.unary).stored()
    assert not hasattr(sides.right, "_written_path") and sides.right.count() == 4 * x.left.count()
    assert sides.invalid([15, 7, 11, 3]) == {0}
    assert max_inclusions(x.left, x.right, x.unary, "refine").masks == [7, 11, 13, 14] == levelwise(x.left, x.right, x.unary).masks
    plan = sides.violators(7)._jdf.queryExecution().optimizedPlan().toString()
    assert "Union" not in plan
