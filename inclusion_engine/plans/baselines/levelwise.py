"""Levelwise search: valid sets of one size are joined into candidates of the next."""

from __future__ import annotations

from pyspark.sql import DataFrame

from ...functions import masks
from ...functions.masks import UnaryInclusion
from ..ledger import Ledger
from ..miner import MiningResult
from .accesses import SearchBudgetExceeded, Validator, maximal


def next_level(valid: set[int]) -> list[int]:
    """Unions of two valid sets that differ in one place each, all of whose subsets of one less are valid."""
    out: set[int] = set()
    by_rest: dict[int, list[int]] = {}
    for m in valid:
        top = 1 << (m.bit_length() - 1)
        by_rest.setdefault(m ^ top, []).append(top)
    for rest, tops in by_rest.items():
        tops.sort()
        for i, a in enumerate(tops):
            for b in tops[i + 1 :]:
                c = rest | a | b
                if all(c ^ (1 << k) in valid for k in masks.bits(c)):
                    out.add(c)
    return sorted(out)


def levelwise(left: DataFrame, right: DataFrame, u: list[UnaryInclusion], max_arity: int | None = None, nulls: str = "strict", budget: int = 100_000, ledger: Ledger | None = None) -> MiningResult:
    ledger = ledger or Ledger(method="levelwise")
    validator = Validator(left, right, u, nulls, ledger)
    found: list[int] = []
    try:
        with ledger.phase("levelwise"):
            level = {1 << x.bit for x in u}
            while level and (max_arity is None or masks.arity(next(iter(level))) < max_arity):
                candidates = next_level(level)
                if len(candidates) > budget:
                    ledger.outcome = "budget"
                    raise SearchBudgetExceeded(f"{len(candidates)} candidates", ledger)
                ledger.rounds += 1
                ledger.details.append({"arity": masks.arity(candidates[0]) if candidates else 0, "candidates": len(candidates)})
                level = {m for m, ok in validator.check(candidates).items() if ok}
                found += level
    finally:
        validator.close()
    return MiningResult(u, maximal(found, u), ledger)
