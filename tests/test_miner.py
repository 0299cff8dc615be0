import random

import pytest
from pyspark.sql import functions as F

from inclusion_engine import workloads as w
from inclusion_engine.functions import columns, masks, registry
from inclusion_engine.functions.masks import unary
from inclusion_engine.operators import coordinates as co
from inclusion_engine.operators import families as fam
from inclusion_engine.operators.unary import discover_unary
from inclusion_engine.operators.validate import is_valid, validate, violation_share
from inclusion_engine.plans.baselines.accesses import SearchBudgetExceeded
from inclusion_engine.plans.baselines.brute import brute_force, brute_force_queries
from inclusion_engine.plans.baselines.hyperclique import hyperclique
from inclusion_engine.plans.baselines.levelwise import levelwise
from inclusion_engine.plans.baselines.traversal import minimal_traversal
from inclusion_engine.plans.ledger import Ledger, hyperclique_best, hyperclique_worst, hyperclique_worst_once
from inclusion_engine.plans.miner import max_inclusions, update_right
from inclusion_engine.sources.repository import read_coordinates, write_coordinates
from inclusion_engine.sources.tables import with_row_id

EXPECTED = {0: {(1, 1), (2, 4), (2, 5)}, 1: {(1, 1), (2, 4), (2, 5)}, 2: {(1, 1), (1, 2), (1, 3), (2, 4)}, 3: {(1, 1), (1, 2), (1, 3), (2, 5)}, 4: {(1, 3), (2, 5)}}


def test_running_example_stages(spark, tmp_path):
    x = w.running_example(spark)
    pairs = co.coordinates(x.left, x.right, x.unary)
    found = {}
    for r in pairs.collect():
        found.setdefault(r.u, set()).add((r.i, r.j))
    assert found == EXPECTED
    lists = co.as_lists(pairs)
    assert {(r.u, r.i): r.js for r in lists.collect()}[2, 1] == [1, 2, 3]
    classes = co.coordinates(x.left, x.right, x.unary, "classes")
    assert {tuple(r) for r in co.classes_as_pairs(classes).collect()} == {tuple(r) for r in pairs.collect()}
    assert co.coordinate_volume(x.left, x.right, x.unary) == 16
    masks_ = {(r.i, r.j): r.mask for r in co.agreement_masks(pairs, 5).collect()}
    assert masks_ == {(1, 1): 15, (1, 2): 12, (1, 3): 28, (2, 4): 7, (2, 5): 27}
    families = fam.row_families(co.agreement_masks(pairs, 5), x.left)
    assert {r.i: r.family for r in families.collect()} == {1: [15, 28], 2: [7, 27]}
    assert fam.fold(families, 5) == [7, 11, 24]
    assert fam.fold_in_order(families, 5)[-1] == (None, [7, 11, 24])
    write_coordinates(lists, str(tmp_path / "c"))
    assert read_coordinates(spark, str(tmp_path / "c"), [2]).count() == 2
    assert {tuple(r) for r in co.as_pairs(read_coordinates(spark, str(tmp_path / "c"))).select("u", "i", "j").collect()} == {tuple(r) for r in pairs.collect()}


def frames(spark, rows, other, n):
    kinds = lambda c: ", ".join(f"{c}{k} string" for k in range(n))
    return spark.createDataFrame(rows, kinds("a")), spark.createDataFrame(other, kinds("b"))


@pytest.mark.parametrize("seed", range(4))
def test_all_methods_agree_on_random_tables(spark, seed):
    rng = random.Random(seed)
    n = rng.randint(2, 4)
    value = lambda nulls: None if rng.random() < nulls else rng.choice("xyz")
    mode = ("strict", "equal", "wildcard", "strict")[seed]
    left_nulls = 0.0 if mode == "strict" else 0.1
    left, right = frames(spark, [tuple(value(left_nulls) for _ in range(n)) for _ in range(12)], [tuple(value(0.1) for _ in range(n)) for _ in range(25)], n)
    u = discover_unary(left, right, nulls=mode)
    assert [(x.lhs, x.rhs) for x in u] == [(x.lhs, x.rhs) for x in discover_unary(left, right, "antijoin", mode)]
    u = masks_only = u[:6]
    u = unary([(x.lhs, x.rhs) for x in masks_only])
    if not u:
        return
    expected = brute_force(left, right, u, mode)
    for strategy in ("pairs", "distinct", "refine"):
        assert max_inclusions(left, right, u, strategy, nulls=mode).masks == expected, strategy
    for method in (levelwise, hyperclique, minimal_traversal):
        assert method(left, right, u, nulls=mode).masks == expected, method
    if len(u) <= 3:
        assert brute_force_queries(left, right, u, mode) == expected
    for m in expected:
        assert is_valid(left, right, masks.lhs_columns(m, u), masks.rhs_columns(m, u), mode)


def test_edges(spark):
    left, right = frames(spark, [("x", "y")], [("x", "z"), ("q", "y")], 2)
    none_left, none_right = left.limit(0), right.limit(0)
    u = unary([("a0", "b0"), ("a1", "b1")])
    for strategy in ("pairs", "distinct", "refine"):
        assert max_inclusions(left, right, u, strategy).masks == [1, 2]
        assert max_inclusions(left, right, u, strategy, min_arity=2).masks == [1, 2]
        assert max_inclusions(none_left, right, u, strategy).masks == [3]
        assert max_inclusions(left, none_right, u, strategy).masks == []
    assert discover_unary(left, none_right) == []
    assert max_inclusions(left, none_right).masks == []
    repeated = unary([("a0", "b0"), ("a0", "b1")])
    both = spark.createDataFrame([("x", "x")], "b0 string, b1 string")
    assert max_inclusions(left, both, repeated, "refine").masks == [3]
    assert max_inclusions(left, both, repeated, "refine", repeats="forbid").masks == [1, 2]
    with pytest.raises(ValueError):
        max_inclusions(left, right, u, nulls="simple")


def test_wide(spark):
    n = 70
    rows = [tuple(str(k) for k in range(n))]
    other = [tuple(str(k) if k < 66 else "-" for k in range(n)), tuple(str(k) if k > 3 else "-" for k in range(n))]
    left, right = frames(spark, rows, other, n)
    u = unary([(f"a{k}", f"b{k}") for k in range(n)])
    expected = masks.keep_maximal([masks.mask_of(range(66)), masks.mask_of(range(4, 70))])
    for strategy in ("distinct", "refine"):
        assert max_inclusions(left, right, u, strategy).masks == expected


@pytest.mark.parametrize("n", [3, 4, 5])
def test_access_counts(spark, n):
    names = [f"a{k}" for k in range(n)]
    row = tuple("v" for _ in range(n))
    left = spark.createDataFrame([row], ", ".join(f"{c} string" for c in names))
    near = spark.createDataFrame([tuple(None if k == j else "v" for k in range(n)) for j in range(n)], left.schema)
    u = unary([(c, c) for c in names])
    best, worst, level, paper = Ledger(), Ledger(), Ledger(), Ledger()
    assert hyperclique(left, left, u, ledger=best).masks == [2**n - 1]
    assert best.accesses_measured == hyperclique_best(n)
    expected = sorted((2**n - 1) ^ (1 << k) for k in range(n))
    assert hyperclique(left, near, u, ledger=worst).masks == expected
    assert worst.accesses_measured == hyperclique_worst_once(n) and hyperclique_worst(n) == hyperclique_worst_once(n) + n - 2
    assert levelwise(left, near, u, ledger=level).masks == expected and level.accesses_measured == 2**n - n - 1
    max_inclusions(left, near, u, "distinct", ledger=paper)
    assert paper.accesses_paper == 2 * n and paper.accesses_measured == 2


def test_budget(spark):
    names = [f"a{k}" for k in range(6)]
    left = spark.createDataFrame([tuple("v" for _ in names)], ", ".join(f"{c} string" for c in names))
    near = spark.createDataFrame([tuple(None if k == j else "v" for k in range(6)) for j in range(6)], left.schema)
    with pytest.raises(SearchBudgetExceeded) as found:
        levelwise(left, near, unary([(c, c) for c in names]), budget=3)
    assert found.value.ledger.outcome == "budget"
    assert hyperclique(left, near, unary([(c, c) for c in names]), branching="seeded", seed=5).stats() == {"n_unary": 6, "n_maximal": 6, "n_max": 5, "n_max_count": 6, "n_min": 5, "n_min_count": 6}


def test_ablation_same_results(spark):
    x = w.dense(spark, "/root/testdata/sf0.001", columns=7)
    ledgers, results = [], []
    for options in ({}, {"prune": False}, {"early_exit": False}, {"distinct": False}, {"batch": 64}):
        ledger = Ledger()
        results.append(max_inclusions(x.left, x.right, x.unary, "refine", ledger=ledger, **options).masks)
        ledgers.append(ledger)
    assert all(r == results[0] for r in results) and results[0]
    assert ledgers[4].rounds <= ledgers[0].rounds
    assert results[0] == brute_force(x.left, x.right, x.unary)


def test_validation_forms(spark):
    left, right = frames(spark, [("x", "y"), ("x", None)], [("x", "y"), (None, "z")], 2)
    for nulls in ("strict", "equal"):
        got = {form: validate(left, right, ["a0", "a1"], ["b0", "b1"], form, nulls) for form in ("anti", "except", "outer")}
        assert set(got.values()) == {False}
    assert is_valid(left, right, ["a0", "a1"], ["b0", "b1"], "wildcard") and is_valid(left, right, ["a0", "a1"], ["b0", "b1"], "simple")
    assert violation_share(left, right, ["a0", "a1"], ["b0", "b1"]) == 0.5


def test_types(spark):
    left = spark.sql("select cast(1.50 as decimal(10,2)) d, -0.0D z, double('nan') q, array(1.0D) v, map('k', 1) m, 1 i")
    right = spark.sql("select cast(1.5 as decimal(20,5)) d, 0.0D z, double('nan') q, array(1.0D) v, map('k', 1) m, 1.0D i")
    u = unary([(c, c) for c in "dzqvm"])
    assert max_inclusions(left, right, u, "refine").masks == [31]
    assert max_inclusions(left, right, u, "distinct").masks == [31]
    assert ("i", "i") not in {(x.lhs, x.rhs) for x in discover_unary(left, right)}
    times = spark.sql("select timestamp'2020-01-01' a, timestamp_ntz'2020-01-01' b")
    assert {(x.lhs, x.rhs) for x in discover_unary(times, times)} == {("a", "a"), ("b", "b")}


def test_update_right(spark):
    x = w.running_example(spark)
    first, added = x.right.where("id <= 3"), x.right.where("id > 3").drop("id")
    families = fam.row_families(co.agreement_masks(co.coordinates(x.left, first, x.unary), 5), x.left)
    assert fam.fold(update_right(families, x.left, added, x.unary), 5) == [7, 11, 24]


def test_column_algebra_and_sql(spark):
    df = spark.createDataFrame([([15, 12, 28, 0], [7, 27])], "a array<long>, b array<long>")
    r = df.select(columns.keep_maximal("a").alias("k"), columns.keep_maximal(columns.meet("a", "b")).alias("m"), columns.text_of(F.lit(5), unary([("a", "x"), ("b", "y"), ("c", "z")])).alias("t")).first()
    assert r.k == [15, 28] and r.m == [7, 11, 24] and r.t == "R[a,c] ⊆ S[x,z]"
    registry.register_sql(spark, families=df)
    q = spark.sql("select keep_maximal(a) k, keep_maximal(meet(a, b)) m, mask_arity(7L) n, implied_by(3L, b) i from families").first()
    assert (q.k, q.m, q.n, q.i) == ([15, 28], [7, 11, 24], 3, True)
    assert spark.sql("select count(*) c from expand_inclusions(7L)").first().c == 7


def test_plans(spark):
    x = w.running_example(spark)
    plan = co.agreement_masks(co.coordinates(x.left, x.right, x.unary), 5)._jdf.queryExecution().executedPlan().toString()
    assert "Cartesian" not in plan and "NestedLoop" not in plan and "partial_bit_or" in plan
    lines = spark.read.parquet("/root/testdata/sf0.001/lineitem.parquet")
    from inclusion_engine.operators.validate import violations

    plan = violations(lines, lines, ["l_tax"], ["l_discount"])._jdf.queryExecution().executedPlan().toString()
    assert "ReadSchema: struct<l_tax:double>" in plan and "ReadSchema: struct<l_discount:double>" in plan
    assert with_row_id(lines).select("id").distinct().count() == lines.count()
