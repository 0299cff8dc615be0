"""Row families without a coordinate for each pair of rows.

Unary inclusions whose values repeat on both sides have coordinates in the number of
rows squared.  On these, rows with equal values stand for each other: classes of rows are
compared in blocks, by codes of their values.  The others keep their coordinates, and
their row pairs get the bits of their classes.  A pair without coordinates of its own
agrees on the bits of its classes only, so no mask is lost.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import columns, masks
from ..functions.masks import UnaryInclusion
from ..sources.tables import token
from . import coordinates as co
from .families import row_families

#: A unary inclusion with more coordinates than so many times the rows of both sides is compared by classes.
MANY = 4
LEFT_BLOCK, RIGHT_BLOCK = 1024, 1 << 15
ROWS, COLUMNS, TABLE_BITS = 128, 8192, 16


def maximal_of_table(seen: np.ndarray) -> np.ndarray:
    """Of a table (rows, 2 ** n) of the masks that each row has, those in no other mask of the row."""
    n = seen.shape[1].bit_length() - 1
    above = seen.copy()
    for k in range(n):
        halves = above.reshape(len(seen), -1, 2, 1 << k)
        halves[:, :, 0] |= halves[:, :, 1]
    covered = np.zeros_like(seen)
    for k in range(n):
        covered.reshape(len(seen), -1, 2, 1 << k)[:, :, 0] |= above.reshape(len(seen), -1, 2, 1 << k)[:, :, 1]
    out = seen & ~covered
    out[:, 0] = False
    return out


def block_families(left: list[np.ndarray], right: list[np.ndarray], bits: list[int], nulls: str) -> list[list[int]]:
    """The maximal agreement masks of each left row with all right rows; one pair of arrays of values for each bit."""
    n, rows, width = len(bits), len(left[0]), len(right[0])
    codes = []
    for x, y in zip(left, right, strict=True):
        both = pd.factorize(np.concatenate([x, y]))[0].astype(np.int32)
        a, b = both[:rows].copy(), both[rows:].copy()
        if nulls != "equal":
            b[b < 0] = -2
        codes.append((a, b))
    small = n <= TABLE_BITS
    kind = np.uint16 if small else np.uint64
    whole = np.array([sum(1 << bits[k] for k in masks.bits(m)) for m in range(1 << n)], dtype=np.int64) if small else None
    out: list[list[int]] = []
    for i in range(0, rows, ROWS):
        part = [a[i : i + ROWS, None] for a, _ in codes]
        many = len(part[0])
        seen = np.zeros((many, 1 << n), dtype=bool) if small else [set() for _ in range(many)]
        for j in range(0, width, COLUMNS):
            mask = np.zeros((many, min(COLUMNS, width - j)), dtype=kind)
            for k, (a, (_, b)) in enumerate(zip(part, codes, strict=True)):
                hit = a == b[None, j : j + COLUMNS]
                if nulls == "wildcard":
                    hit |= a < 0
                mask |= hit.astype(kind) << kind(k if small else bits[k])
            if small:
                seen.ravel()[(mask.astype(np.int32) + (np.arange(many, dtype=np.int32)[:, None] << n)).ravel()] = True
            else:
                for row, found in zip(seen, mask, strict=True):
                    row.update(np.unique(found).tolist())
        if small:
            at, which = np.nonzero(maximal_of_table(seen))
            out += [x.tolist() for x in np.split(whole[which], np.searchsorted(at, np.arange(1, many)))]
        else:
            out += [masks.keep_maximal(x) for x in seen]
    return out


def class_families(a: DataFrame, b: DataFrame, at: list[tuple[int, int, int]], nulls: str) -> DataFrame:
    """(c, family) for each left class, an array c of values, with all right classes d; ``at``: (bit, place in c, place in d)."""
    left_blocks, right_blocks = -(-a.count() // LEFT_BLOCK) or 1, -(-b.count() // RIGHT_BLOCK) or 1
    spark = a.sparkSession
    part = lambda c, n: F.pmod(F.xxhash64(c), F.lit(n)).cast("int")
    lefts = a.withColumn("p", part("c", left_blocks)).crossJoin(F.broadcast(spark.range(right_blocks).select(F.col("id").cast("int").alias("q"))))
    rights = b.withColumn("q", part("d", right_blocks)).crossJoin(F.broadcast(spark.range(left_blocks).select(F.col("id").cast("int").alias("p"))))

    def run(x: pd.DataFrame, y: pd.DataFrame) -> pd.DataFrame:
        if not len(x) or not len(y):
            return pd.DataFrame({"c": x["c"], "family": [[] for _ in range(len(x))]})
        of = lambda values, k: np.array([v[k] for v in values], dtype=object)
        cs, ds = x["c"].tolist(), y["d"].tolist()
        found = block_families([of(cs, i) for _, i, _ in at], [of(ds, j) for _, _, j in at], [u for u, _, _ in at], nulls)
        return pd.DataFrame({"c": cs, "family": found})

    parts = lefts.groupBy("p", "q").cogroup(rights.groupBy("p", "q")).applyInPandas(run, "c array<string>, family array<bigint>")
    if right_blocks == 1:
        return parts
    return parts.groupBy("c").agg(columns.keep_maximal(F.flatten(F.collect_list("family"))).alias("family"))


def _agree(a: Column, b: Column, nulls: str) -> Column:
    if nulls == "equal":
        return a.eqNullSafe(b)
    return a.isNull() | (a == b) if nulls == "wildcard" else a == b


def families_of_rows(left: DataFrame, right: DataFrame, u: list[UnaryInclusion], n: int, volumes: dict[int, int], nulls: str = "strict") -> DataFrame:
    """(i, family) of the rows of ``left``; both sides have an id column. ``volumes``: the coordinates of each unary inclusion."""
    some = MANY * (left.count() + right.count())
    heavy = [x for x in u if volumes.get(x.bit, 0) > some]
    light = [x for x in u if x not in heavy]
    if not heavy:
        return row_families(co.agreement_masks(co.coordinates(left, right, u, nulls=nulls), n), left)
    lefts, rights = list(dict.fromkeys(x.lhs for x in heavy)), list(dict.fromkeys(x.rhs for x in heavy))
    at = [(x.bit, lefts.index(x.lhs), rights.index(x.rhs)) for x in heavy]
    a = left.select(F.col("id").alias("i"), F.array(*[token(left, c) for c in lefts]).alias("c"))
    b = right.select(F.col("id").alias("j"), F.array(*[token(right, c) for c in rights]).alias("d"))
    families = a.join(class_families(a.select("c").distinct(), b.select("d").distinct(), at, nulls), "c").select("i", "family")
    if not light:
        return families
    mask = F.col("mask")
    for bit, p, q in at:
        mask = mask.bitwiseOR(F.when(_agree(F.get("c", F.lit(p)), F.get("d", F.lit(q)), nulls), F.lit(1 << bit).cast("long")).otherwise(F.lit(0).cast("long")))
    own = co.agreement_masks(co.coordinates(left, right, light, nulls=nulls), n).join(a, "i").join(b, "j").select("i", mask.alias("mask")).groupBy("i").agg(F.collect_set("mask").alias("own"))
    both = F.concat("family", F.coalesce("own", F.array().cast("array<bigint>")))
    return families.join(own, "i", "left").select("i", columns.keep_maximal(both).alias("family"))
