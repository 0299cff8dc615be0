"""Masks validated on numbered values: equal to brute force, with nulls, many words a key, and no value at all; searches that share a validator ask once."""

import itertools
import random

import pytest

from inclusion_engine.functions import masks
from inclusion_engine.plans.baselines import accesses
from inclusion_engine.plans.baselines.hyperclique import hyperclique
from inclusion_engine.plans.ledger import Ledger
from inclusion_engine.plans.sides import Sides


@pytest.mark.parametrize("nulls", ["strict", "equal"])
def test_invalid_equals_brute_force(spark, nulls):
    draw = random.Random(5)
    names = [f"c{k}" for k in range(6)]
    row = lambda: (draw.choice([None, 1, 2, 3]), draw.choice([None, 1, 2]), draw.choice("ab"), draw.choice(["a", "b", None]), draw.choice([0.0, -0.0, 1.5]), draw.randrange(40))
    right = [row() for _ in range(400)]
    left = [(*r[:5], draw.randrange(40)) for r in right[:60]] + [row() for _ in range(5)]
    schema = "c0 long, c1 long, c2 string, c3 string, c4 double, c5 int"
    u = masks.unary((c, c) for c in names)
    sides = Sides(spark.createDataFrame(left, schema), spark.createDataFrame(right, schema), u, nulls).stored()
    asked = list(range(1, 64))
    cut = lambda r, m: tuple(r[k] for k in masks.bits(m))
    expected = set()
    for at, m in enumerate(asked):
        held = {cut(r, m) for r in right if nulls == "equal" or None not in cut(r, m)}
        if any(cut(r, m) not in held for r in left):
            expected.add(at)
    assert 0 < len(expected) < len(asked)
    assert sides.invalid(asked) == expected
    # numbers of many bits: a key takes several words
    a, b, _ = sides.coded()
    sides.codes = (a, b, 31)
    assert sides.invalid(asked) == expected
    sides.forget()


def test_no_values(spark):
    empty = spark.createDataFrame([], "a long, b string")
    null = spark.createDataFrame([(None, None)], "a long, b string")
    u = masks.unary([("a", "a"), ("b", "b")])
    assert Sides(empty, null, u).stored().invalid([1, 3]) == set()
    assert Sides(null, empty, u).stored().invalid([1, 3]) == {0, 1}
    assert Sides(null, null, u, "equal").stored().invalid([1, 3]) == set()
    assert Sides(null, null, u).stored().invalid([3]) == {0}


def test_shared_validator_asks_once(spark):
    n = 4
    left = spark.createDataFrame([("v",) * n], ", ".join(f"a{k} string" for k in range(n)))
    right = spark.createDataFrame([tuple(None if k == j else "v" for k in range(n)) for j in range(n)], left.schema)
    u = masks.unary((f"a{k}", f"a{k}") for k in range(n))
    shared = accesses.Validator(left, right, u, "strict", counted := Ledger())
    first = hyperclique(left, right, u, validator=shared)
    asked = counted.accesses_measured
    second = hyperclique(left, right, u, branching="seeded", validator=shared)
    shared.close()
    assert asked == 2**n - n - 1 == counted.accesses_measured
    assert first.masks == second.masks == sorted(masks.mask_of(c) for c in itertools.combinations(range(n), n - 1))
