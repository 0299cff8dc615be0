"""Inclusions as bit masks, and the algebra of antichains on the driver and in Arrow kernels.

Bit k of a mask stands for the k-th unary inclusion.  Masks are Python integers of
any width; families of up to 63 bits are handled by numpy.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from dataclasses import dataclass
from itertools import combinations

import numpy as np

NARROW = 63
#: Masks are compared in squares of so many, and met in blocks of so many pairs: a few MB at a time.
SQUARE, PAIRS = 1024, 1 << 20


@dataclass(frozen=True, order=True)
class UnaryInclusion:
    bit: int
    lhs: str
    rhs: str
    family: str = ""

    def __str__(self) -> str:
        return f"{self.lhs}⊆{self.rhs}"


def unary(pairs: Iterable[tuple[str, str]]) -> list[UnaryInclusion]:
    """Unary inclusions of (left column, right column) pairs, with bits in the given order."""
    return [UnaryInclusion(k, a, b) for k, (a, b) in enumerate(pairs)]


def bits(mask: int) -> list[int]:
    out, k = [], 0
    while mask:
        if mask & 1:
            out.append(k)
        mask >>= 1
        k += 1
    return out


def mask_of(positions: Iterable[int]) -> int:
    out = 0
    for k in positions:
        out |= 1 << k
    return out


def arity(mask: int) -> int:
    return int(mask).bit_count()


def lhs_columns(mask: int, u: list[UnaryInclusion]) -> list[str]:
    return [u[k].lhs for k in bits(mask)]


def rhs_columns(mask: int, u: list[UnaryInclusion]) -> list[str]:
    return [u[k].rhs for k in bits(mask)]


def text_of(mask: int, u: list[UnaryInclusion]) -> str:
    return f"R[{','.join(lhs_columns(mask, u))}] ⊆ S[{','.join(rhs_columns(mask, u))}]"


def parse_inclusion(text: str, u: list[UnaryInclusion]) -> int:
    """The mask of a rendered inclusion."""
    left, right = (side[side.index("[") + 1 : side.rindex("]")].split(",") for side in text.split("⊆"))
    where = {(x.lhs, x.rhs): x.bit for x in u}
    return mask_of(where[pair] for pair in zip((c.strip() for c in left), (c.strip() for c in right), strict=True))


def subset(a: int, b: int) -> bool:
    return a & b == a


def is_maximal(mask: int, family: Iterable[int]) -> bool:
    return not any(mask != other and subset(mask, other) for other in family)


def _maximal_narrow(masks: np.ndarray) -> np.ndarray:
    masks = np.unique(masks)
    size = np.bitwise_count(masks)
    order = np.argsort(size, kind="stable")[::-1]
    masks, size = masks[order], size[order]
    kept = masks[:0]
    for level in np.unique(size)[::-1]:
        here = masks[size == level]
        for k in range(0, len(here), SQUARE):
            part = here[k : k + SQUARE]
            covered = np.zeros(len(part), dtype=bool)
            for j in range(0, len(kept), SQUARE):
                covered |= ((part[:, None] & kept[None, j : j + SQUARE]) == part[:, None]).any(axis=1)
            here[k : k + SQUARE] = np.where(covered, 0, part)
        kept = np.concatenate([kept, here[here != 0]])
    return kept


def keep_maximal(family: Iterable[int]) -> list[int]:
    """The non-empty members that are in no other member, in order."""
    members = {int(m) for m in family if m}
    if not members:
        return []
    if max(members) >> NARROW == 0:
        return sorted(_maximal_narrow(np.array(list(members), dtype=np.uint64)).tolist())
    out: list[int] = []
    for m in sorted(members, key=arity, reverse=True):
        if not any(subset(m, other) for other in out):
            out.append(m)
    return sorted(out)


def meet(a: Iterable[int], b: Iterable[int]) -> list[int]:
    """All non-empty intersections of a member of one family with a member of the other."""
    a, b = list(a), list(b)
    if not a or not b:
        return []
    if max(*a, *b) >> NARROW == 0:
        x, y = np.array(a, dtype=np.uint64), np.array(b, dtype=np.uint64)
        step = max(1, PAIRS // len(y))
        both = np.unique(np.concatenate([np.unique(np.bitwise_and.outer(x[k : k + step], y)) for k in range(0, len(x), step)]))
        return both[both != 0].tolist()
    return sorted({x & y for x in a for y in b} - {0})


def covered(running: Iterable[int], family: Iterable[int]) -> bool:
    """Whether every running member lies within some member of the family (the row then changes nothing)."""
    family = list(family)
    return all(any(subset(m, other) for other in family) for m in running)


class AntichainTooLarge(RuntimeError):
    """The running result has more members than the budget allows."""


def fold(families: Iterable[Iterable[int]], start: Iterable[int], budget: int | None = None, early_exit: bool = True) -> list[int]:
    """What a chain of families leaves of ``start``: meet and keep_maximal, family by family."""
    out = keep_maximal(start)
    for family in families:
        family = list(family)
        if early_exit and covered(out, family):
            continue
        out = keep_maximal(meet(out, family))
        if budget is not None and len(out) > budget:
            raise AntichainTooLarge(f"{len(out)} maximal sets, budget {budget}")
        if not out:
            break
    return out


def fold_steps(families: Iterable[Iterable[int]], start: Iterable[int]) -> Iterator[list[int]]:
    """The running result before each family, then the final one."""
    out = keep_maximal(start)
    yield out
    for family in families:
        out = keep_maximal(meet(out, family))
        yield out


def expand(family: Iterable[int], min_arity: int = 1) -> list[int]:
    """All masks implied by a family."""
    out: set[int] = set()
    for m in family:
        b = bits(m)
        for k in range(max(min_arity, 1), len(b) + 1):
            out |= {mask_of(c) for c in combinations(b, k)}
    return sorted(out)


def implied_by(mask: int, family: Iterable[int]) -> bool:
    return any(subset(mask, m) for m in family)


def one_to_one(family: Iterable[int], u: list[UnaryInclusion]) -> list[int]:
    """Maximal sub-masks in which no column occurs twice on its side."""
    clash = [mask_of(v.bit for v in u if v.bit != x.bit and (v.lhs == x.lhs or v.rhs == x.rhs)) for x in u]
    out: set[int] = set()
    seen: set[int] = set()
    work = list(family)
    while work:
        m = work.pop()
        if m in seen:
            continue
        seen.add(m)
        bad = next((k for k in bits(m) if clash[k] & m), None)
        if bad is None:
            out.add(m)
        else:
            work += [m & ~(1 << bad), m & ~clash[bad]]
    return keep_maximal(out)


def with_min_arity(family: Iterable[int], n: int, min_arity: int) -> list[int]:
    """From arity 2 on, unary members go; if nothing else is left, all unary inclusions are the result."""
    family = list(family)
    if min_arity <= 1:
        return sorted(family)
    large = [m for m in family if arity(m) >= min_arity]
    if large or not family:
        return sorted(large)
    return [1 << k for k in range(n)]


def words_of(mask: int, n: int) -> list[int]:
    """A mask of n bits as 63-bit words, lowest first."""
    return [(mask >> (NARROW * k)) & ((1 << NARROW) - 1) for k in range(max(1, -(-n // NARROW)))]


def from_words(words: Iterable[int]) -> int:
    return sum(int(w) << (NARROW * k) for k, w in enumerate(words))
