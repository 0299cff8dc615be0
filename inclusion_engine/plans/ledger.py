"""What a run costs: accesses, rounds, rows, sizes, time."""

from __future__ import annotations

import time
from collections.abc import Iterator
from contextlib import contextmanager
from dataclasses import asdict, dataclass, field

from pyspark.sql import DataFrame, SparkSession


@dataclass
class Ledger:
    method: str = ""
    workload: str = ""
    accesses_paper: int = 0
    #: Scans of a source, and validations.
    accesses_measured: int = 0
    #: Value lists of a side of a unary inclusion that were read to form coordinates.
    list_reads: int = 0
    rounds: int = 0
    rows_folded: int = 0
    coordinates: int = 0
    max_antichain: int = 0
    seconds: float = 0.0
    outcome: str = "ok"
    phases: dict[str, float] = field(default_factory=dict)
    details: list[dict] = field(default_factory=list)

    @contextmanager
    def phase(self, name: str) -> Iterator[None]:
        began = time.perf_counter()
        try:
            yield
        finally:
            took = time.perf_counter() - began
            self.phases[name] = self.phases.get(name, 0.0) + took
            self.seconds += took

    def antichain(self, size: int) -> None:
        self.max_antichain = max(self.max_antichain, size)


LEDGER = "method string, workload string, accesses_paper long, accesses_measured long, list_reads long, rounds int, rows_folded long, coordinates long, max_antichain int, seconds double, outcome string"


def ledger_frame(spark: SparkSession, ledgers: list[Ledger]) -> DataFrame:
    names = [x.split()[0] for x in LEDGER.split(", ")]
    return spark.createDataFrame([tuple(asdict(x)[n] for n in names) for x in ledgers], LEDGER)


def coordinate_accesses(n: int) -> int:
    """Ordered reads of the coordinate method: two for each unary inclusion."""
    return 2 * n


def hyperclique_best(n: int) -> int:
    """Validations of the hyperclique method if one inclusion of all n is valid: all pairs, then it."""
    return n * (n - 1) // 2 + 1


def hyperclique_worst(n: int) -> int:
    """Validations if all but the inclusion of all n are valid, each round's clique counted."""
    return 2**n - 3


def hyperclique_worst_once(n: int) -> int:
    """The same for a miner that validates the one clique once."""
    return 2**n - n - 1


def levelwise_implied(n: int) -> int:
    """Inclusions implied by one of arity n, unary ones included."""
    return 2**n - 1
