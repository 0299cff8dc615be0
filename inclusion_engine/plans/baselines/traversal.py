"""Minimal-traversal search: a negative border of invalid sets, and the maximal sets that avoid it."""

from __future__ import annotations

from pyspark.sql import DataFrame

from ...functions import masks
from ...functions.masks import UnaryInclusion
from ..ledger import Ledger
from ..miner import MiningResult
from .accesses import SearchBudgetExceeded, Validator, maximal
from .levelwise import next_level


def minimal_sets(sets: set[int]) -> list[int]:
    out: list[int] = []
    for m in sorted(sets, key=masks.arity):
        if not any(masks.subset(other, m) for other in out):
            out.append(m)
    return out


def transversals(border: list[int], budget: int) -> list[int]:
    """The minimal sets that meet every set of a border, one border set after another."""
    out = [0]
    for edge in border:
        out = minimal_sets({t if t & edge else t | 1 << b for t in out for b in masks.bits(edge)})
        if len(out) > budget:
            raise MemoryError
    return out


def minimal_traversal(left: DataFrame, right: DataFrame, u: list[UnaryInclusion], start_arity: int = 2, error_threshold: float = 0.1, nulls: str = "strict", budget: int = 100_000, ledger: Ledger | None = None) -> MiningResult:
    """error_threshold: an invalid optimistic set with a smaller share of violators is searched from the top down, others from below."""
    ledger = ledger or Ledger(method="traversal")
    validator = Validator(left, right, u, nulls, ledger)
    full = (1 << len(u)) - 1
    valid: set[int] = {1 << x.bit for x in u}
    invalid: set[int] = set()
    try:
        with ledger.phase("traversal"):
            level = set(valid)
            for _ in range(start_arity - 1):
                checked = validator.check(next_level(level))
                level = {m for m, ok in checked.items() if ok}
                valid |= level
                invalid |= {m for m, ok in checked.items() if not ok}
            while full:
                border = minimal_sets(invalid)
                try:
                    optimistic = masks.keep_maximal(full & ~t for t in transversals(border, budget))
                except MemoryError:
                    ledger.outcome = "budget"
                    raise SearchBudgetExceeded(f"more than {budget} transversals", ledger) from None
                ledger.rounds += 1
                ledger.details.append({"border": len(border), "optimistic": len(optimistic)})
                checked = validator.check([m for m in optimistic if not masks.implied_by(m, valid)])
                valid |= {m for m, ok in checked.items() if ok}
                wrong = [m for m, ok in checked.items() if not ok]
                if not wrong:
                    break
                for m in wrong:
                    invalid |= _minimal_invalid(m, validator, valid, validator.share(m) < error_threshold)
    finally:
        validator.close()
    return MiningResult(u, maximal(list(valid), u), ledger)


def _minimal_invalid(m: int, validator: Validator, valid: set[int], from_top: bool) -> set[int]:
    """Some minimal invalid sets within an invalid one; what turns out valid on the way is added to ``valid``."""
    if from_top:
        while True:
            below = [m & ~(1 << b) for b in masks.bits(m)]
            checked = validator.check([x for x in below if not masks.implied_by(x, valid)])
            valid |= {x for x, ok in checked.items() if ok}
            bad = [x for x, ok in checked.items() if not ok]
            if not bad:
                return {m}
            m = bad[0]
    level = {1 << b for b in masks.bits(m)}
    while level:
        candidates = next_level(level)
        checked = validator.check([x for x in candidates if not masks.implied_by(x, valid)])
        bad = {x for x, ok in checked.items() if not ok}
        valid |= {x for x, ok in checked.items() if ok}
        if bad:
            return bad
        level = set(candidates)
    return {m}
