"""The same algebra as Column expressions, for masks of up to 63 bits."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from .masks import UnaryInclusion


def arity(mask: Column | str) -> Column:
    return F.bit_count(mask)


def subset(a: Column, b: Column) -> Column:
    return a.bitwiseAND(b) == a


def proper_subset(a: Column, b: Column) -> Column:
    return subset(a, b) & (a != b)


def keep_maximal(family: Column | str) -> Column:
    """Of an array of masks, the non-empty ones in no other one, sorted."""
    some = F.filter(F.array_distinct(family), lambda m: m != 0)
    return F.array_sort(F.filter(some, lambda m: ~F.exists(some, lambda other: proper_subset(m, other))))


def meet(a: Column | str, b: Column | str) -> Column:
    """The non-empty pairwise intersections of two arrays of masks, sorted."""
    both = F.flatten(F.transform(a, lambda x: F.transform(b, lambda y: x.bitwiseAND(y))))
    return F.array_sort(F.filter(F.array_distinct(both), lambda m: m != 0))


def implied_by(mask: Column, family: Column | str) -> Column:
    return F.exists(family, lambda m: subset(mask, m))


def is_maximal(mask: Column, family: Column | str) -> Column:
    return ~F.exists(family, lambda m: proper_subset(mask, m))


def sides(mask: Column, u: list[UnaryInclusion]) -> tuple[Column, Column]:
    """The left and right columns of a mask, as arrays."""
    at = F.filter(F.sequence(F.lit(0), F.lit(len(u) - 1)), lambda k: F.getbit(mask, k) == 1)
    left, right = F.array(*[F.lit(x.lhs) for x in u]), F.array(*[F.lit(x.rhs) for x in u])
    return F.transform(at, lambda k: F.get(left, k)), F.transform(at, lambda k: F.get(right, k))


def text_of(mask: Column, u: list[UnaryInclusion]) -> Column:
    left, right = sides(mask, u)
    return F.concat(F.lit("R["), F.concat_ws(",", left), F.lit("] ⊆ S["), F.concat_ws(",", right), F.lit("]"))
