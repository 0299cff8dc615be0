"""All subsets, against the definition; for tests and small inputs."""

from __future__ import annotations

from pyspark.sql import DataFrame

from ...functions import masks
from ...functions.masks import UnaryInclusion
from ...operators.validate import is_valid
from ...sources.tables import canonical


def brute_force(left: DataFrame, right: DataFrame, u: list[UnaryInclusion], nulls: str = "strict") -> list[int]:
    """The maximal valid masks, by comparing all rows on the driver."""
    a = [tuple(r) for r in left.select(*[canonical(left, x.lhs).alias(f"c{x.bit}") for x in u]).distinct().collect()]
    b = [tuple(r) for r in right.select(*[canonical(right, x.rhs).alias(f"c{x.bit}") for x in u]).distinct().collect()]

    def agree(x: object, y: object) -> bool:
        if x is None:
            return nulls == "wildcard" or (nulls == "equal" and y is None)
        return y is not None and x == y

    rows = [[masks.mask_of(k for k in range(len(u)) if agree(x[k], y[k])) for y in b] for x in a]
    valid = [m for m in range(1, 1 << len(u)) if all(any(masks.subset(m, s) for s in row) for row in rows)]
    return masks.keep_maximal(valid)


def brute_force_queries(left: DataFrame, right: DataFrame, u: list[UnaryInclusion], nulls: str = "strict") -> list[int]:
    """The same by one validation query for each subset."""
    return masks.keep_maximal(m for m in range(1, 1 << len(u)) if is_valid(left, right, masks.lhs_columns(m, u), masks.rhs_columns(m, u), nulls))
