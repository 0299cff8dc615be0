"""Hyperclique search: valid k-sets are hyperedges, maximal cliques are optimistic candidates."""

from __future__ import annotations

import random
from itertools import combinations
from math import comb

from pyspark.sql import DataFrame

from ...functions import masks
from ...functions.masks import UnaryInclusion
from ..ledger import Ledger
from ..miner import MiningResult
from .accesses import SearchBudgetExceeded, Validator, maximal


class CliqueSearch:
    """Maximal cliques of a k-uniform hypergraph of masks: sets of more than k nodes all of whose k-subsets are edges.

    A graph whose edges do not make one clique of all their nodes is split at a
    missing edge: one part may not hold one of its nodes, the next one not
    another.  branching: lowest (the first missing edge) or seeded (any).
    """

    def __init__(self, edges: set[int], k: int, budget: int, branching: str = "lowest", seed: int = 0) -> None:
        self.edges, self.k, self.budget, self.branching, self.random = edges, k, budget, branching, random.Random(seed)
        self.steps, self.depth = 0, 0

    def cliques(self, nodes: int) -> list[int]:
        out: set[int] = set()
        seen: set[int] = set()
        work = [(nodes, 0)]
        while work:
            part, depth = work.pop()
            if part in seen or masks.arity(part) <= self.k or any(masks.subset(part, c) for c in out):
                continue
            seen.add(part)
            self.steps, self.depth = self.steps + 1, max(self.depth, depth)
            if self.steps > self.budget:
                raise MemoryError
            missing = self._missing(part)
            if missing is None:
                out.add(part)
                continue
            work += [(part & ~(1 << b), depth + 1) for b in masks.bits(missing)]
        return masks.keep_maximal(out)

    def _missing(self, part: int) -> int | None:
        absent = (m for c in combinations(masks.bits(part), self.k) if (m := masks.mask_of(c)) not in self.edges)
        if self.branching == "lowest":
            return next(absent, None)
        rest = list(absent)
        return self.random.choice(rest) if rest else None


def hyperclique(left: DataFrame, right: DataFrame, u: list[UnaryInclusion], nulls: str = "strict", budget: int = 200_000, branching: str = "lowest", seed: int = 0, ledger: Ledger | None = None, validator: Validator | None = None) -> MiningResult:
    """``validator``: one that other searches of the same sides share; what it knows is not asked again, and its own ledger counts."""
    ledger = ledger or Ledger(method="hyperclique")
    shared, validator = validator is not None, validator or Validator(left, right, u, nulls, ledger)
    result: list[int] = []
    every: set[int] = set()
    n = len(u)
    try:
        with ledger.phase("hyperclique"):
            k = 2
            asked = [masks.mask_of(c) for c in combinations(range(n), 2)]
            edges = {m for m, ok in validator.check(asked).items() if ok}
            while edges:
                every |= edges
                nodes = 0
                for e in edges:
                    nodes |= e
                search = CliqueSearch(edges, k, budget, branching, seed)
                try:
                    found = search.cliques(nodes)
                except MemoryError:
                    ledger.outcome = "budget"
                    raise SearchBudgetExceeded(f"more than {budget} clique steps at arity {k}", ledger) from None
                checked = validator.check([c for c in found if not masks.implied_by(c, result)])
                result = masks.keep_maximal([*result, *(c for c, ok in checked.items() if ok)])
                rejected = [c for c, ok in checked.items() if not ok]
                size = masks.arity(nodes)
                ledger.rounds += 1
                ledger.details.append({"k": k, "nodes": size, "edges": len(edges), "density": len(edges) / comb(size, k), "cliques": len(found), "rejected": len(rejected), "depth": search.depth, "steps": search.steps})
                if not rejected:
                    break
                larger = {masks.mask_of(c) for r in rejected for c in combinations(masks.bits(r), k + 1)}
                known = {m for m in larger if masks.implied_by(m, result)}
                edges = known | {m for m, ok in validator.check(sorted(larger - known)).items() if ok}
                k += 1
    finally:
        if not shared:
            validator.close()
    return MiningResult(u, maximal([*result, *every], u), ledger)
