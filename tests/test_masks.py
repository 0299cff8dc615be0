import random

from hypothesis import given
from hypothesis import strategies as st

from inclusion_engine.functions import masks as m

FAMILY = st.lists(st.integers(1, 2**8 - 1), min_size=1, max_size=8)


def down(family):
    return set(m.expand(family))


@given(FAMILY, FAMILY, FAMILY)
def test_fold_is_intersection_of_down_sets(a, b, c):
    assert down(m.keep_maximal(a)) == down(a)
    assert down(m.meet(a, b)) == down(a) & down(b)
    start = [2**8 - 1]
    assert m.fold([a, b, c], start) == m.fold([c, a, b, a], start) == m.fold([m.fold([a, b], start)], m.keep_maximal(c))


@given(FAMILY)
def test_antichain(a):
    out = m.keep_maximal(a)
    assert all(m.is_maximal(x, out) for x in out)
    assert all(m.implied_by(x, out) for x in a)


@given(FAMILY, FAMILY)
def test_early_exit_changes_nothing(running, family):
    running = m.keep_maximal(running)
    if m.covered(running, family):
        assert m.keep_maximal(m.meet(running, family)) == running


def test_early_exit_needs_every_running_member_covered():
    # {ab, bc} and a row with {ab}: each member of the row's family holds a running member, but bc is not covered
    ab, bc = 0b011, 0b110
    assert not m.covered([ab, bc], [ab])
    assert m.fold([[ab]], [ab, bc]) == [ab]


def test_wide_masks_agree_with_narrow_ones():
    rng = random.Random(3)
    small = [[rng.getrandbits(12) for _ in range(5)] for _ in range(4)]
    wide = [[x << 60 for x in f] for f in small]
    assert [x << 60 for x in m.fold(small, [2**12 - 1])] == m.fold(wide, [(2**12 - 1) << 60])
    assert m.from_words(m.words_of(5 << 70, 80)) == 5 << 70


def test_min_arity():
    assert m.with_min_arity([0b011, 0b100], 3, 1) == [0b011, 0b100]
    assert m.with_min_arity([0b011, 0b100], 3, 2) == [0b011]
    assert m.with_min_arity([0b001, 0b100], 3, 2) == [0b001, 0b010, 0b100]


def test_one_to_one():
    u = m.unary([("a", "x"), ("a", "y"), ("b", "y"), ("c", "z")])
    assert m.one_to_one([0b1111], u) == m.keep_maximal([0b1101, 0b1010])


def test_text_round_trip():
    u = m.unary([("a", "x"), ("b", "y"), ("c", "z")])
    assert m.text_of(0b101, u) == "R[a,c] ⊆ S[x,z]"
    assert m.parse_inclusion(m.text_of(0b101, u), u) == 0b101


def test_expand_counts():
    assert len(m.expand([2**9 - 1])) == 2**9 - 1
    assert len(m.expand([2**9 - 1], 2)) == 2**9 - 1 - 9
