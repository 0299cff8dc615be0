"""Validation against the data, counted."""

from __future__ import annotations

from pyspark.sql import DataFrame

from ...functions import masks
from ...functions.masks import UnaryInclusion
from ..ledger import Ledger
from ..sides import Sides


class SearchBudgetExceeded(RuntimeError):
    """A driver-side search passed its budget (where a smaller machine would run out of memory)."""

    def __init__(self, what: str, ledger: Ledger) -> None:
        super().__init__(what)
        self.ledger = ledger


class Validator:
    """Answers whether masks are valid; each mask is asked of the data once and counts as one access."""

    def __init__(self, left: DataFrame, right: DataFrame, u: list[UnaryInclusion], nulls: str, ledger: Ledger) -> None:
        self.sides, self.u, self.ledger = Sides(left, right, u, nulls).stored(), u, ledger
        self.known: dict[int, bool] = {1 << x.bit: True for x in u}

    def check(self, wanted: list[int]) -> dict[int, bool]:
        new = [m for m in dict.fromkeys(wanted) if m not in self.known]
        for k in range(0, len(new), 400):
            part = new[k : k + 400]
            bad = self.sides.invalid(part)
            self.known |= {m: at not in bad for at, m in enumerate(part)}
        self.ledger.accesses_measured += len(new)
        return {m: self.known[m] for m in wanted}

    def share(self, mask: int) -> float:
        """Distinct violating left vectors over distinct left vectors."""
        total = self.sides.left.count()
        return self.sides.violators(mask).count() / total if total else 0.0

    def close(self) -> None:
        self.sides.forget()


def maximal(valid: list[int], u: list[UnaryInclusion]) -> list[int]:
    return masks.keep_maximal([*valid, *(1 << x.bit for x in u)])
