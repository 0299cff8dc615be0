"""A pair of tables reduced to what mining needs: the distinct value vectors of the columns that take part."""

from __future__ import annotations

import copy
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Row
from pyspark.sql import functions as F

from ..functions.masks import NARROW, UnaryInclusion, bits, keep_maximal
from ..sources.tables import canonical, forget, is_scan, release, token, with_row_id, written

#: Above so many members, they are tested by one join of projections on numbered values instead of a join each.
FEW = 12
#: Sides of more rows are tested mask by mask, so that the shuffles of one mask at a time lie on disk.
LARGE = 4_000_000
#: Up to so many bits, all masks of a batch are few.
FEW_BITS = 6
#: Spark's row ids hold the number of a partition above so many bits.
ID_BITS = 33
#: Projections go back to Spark in batches of about so many rows.
PROJECTED = 1 << 16
#: Coded rows are projected in blocks of about so many, in which equal projections meet.
CODED = 1 << 17
#: At most so many violators are kept for each of many masks.
KEPT = 8


def _maximal(part: pd.DataFrame) -> pd.DataFrame:
    kept = keep_maximal(part["_w0"].tolist())
    return pd.DataFrame({"_row": np.full(len(kept), part["_row"].iloc[0]), "_w0": np.array(kept, dtype=np.int64)})


def _projections(keys: list[list[int]], width: int, words: int, drop_nulls: bool, row: int | None = None):
    """(_m, _w0..): the distinct projections of coded rows on each mask, given as places of columns; ``width`` bits a code, packed in place of the mask's columns.

    ``row``: the place of an id, of which each projection gets the smallest one as a last column.
    """
    per = 63 // width

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, rows = [], 0
        for codes in _blocks(batches):
            for at, places in enumerate(keys):
                key = np.zeros((len(codes[0]), words + (row is not None)), dtype=np.int64)
                whole = np.ones(len(key), dtype=bool)
                for i, c in enumerate(places):
                    key[:, i // per] |= codes[c] << (width * (i % per))
                    whole &= codes[c] != 0
                if row is not None:
                    key[:, words] = codes[row]
                if drop_nulls:
                    key = key[whole]
                key = _first(key, words)
                held.append(np.column_stack([np.full(len(key), at), key]))
                rows += len(key)
                if rows >= PROJECTED:
                    yield _batch(held)
                    held, rows = [], 0
        if rows:
            yield _batch(held)

    def _blocks(batches: Iterator[pa.RecordBatch]) -> Iterator[list[np.ndarray]]:
        parts, many = [], 0
        for batch in batches:
            parts.append([c.to_numpy(zero_copy_only=False).astype(np.int64) for c in batch.columns])
            many += batch.num_rows
            if many >= CODED:
                yield [np.concatenate(c) for c in zip(*parts, strict=True)]
                parts, many = [], 0
        if many:
            yield [np.concatenate(c) for c in zip(*parts, strict=True)]

    def _first(key: np.ndarray, words: int) -> np.ndarray:
        """The first row of each value of the first columns, in the order of all."""
        key = key[np.argsort(key[:, 0])] if key.shape[1] == 1 else key[np.lexsort(key.T[::-1])]
        new = np.ones(len(key), dtype=bool)
        new[1:] = (key[1:, :words] != key[:-1, :words]).any(axis=1)
        return key[new]

    def _batch(held: list[np.ndarray]) -> pa.RecordBatch:
        every = np.concatenate(held)
        names = ["_m", *[f"_w{k}" for k in range(words)], "_row"]
        return pa.record_batch([pa.array(every[:, k].copy(), pa.int64()) for k in range(every.shape[1])], names=names[: every.shape[1]])

    return run


def equal(a: Column, b: Column, nulls: str) -> Column:
    if nulls == "equal":
        return a.eqNullSafe(b)
    if nulls == "wildcard":
        return a.isNull() | (a == b)
    return a == b


class Sides:
    """Left columns a0.., right columns b0..; ``left_of`` and ``right_of`` map a bit to its columns."""

    def __init__(self, left: DataFrame, right: DataFrame, u: list[UnaryInclusion], nulls: str = "strict", distinct: bool = True) -> None:
        self.u, self.nulls, self.spark = u, nulls, left.sparkSession
        lefts, rights = list(dict.fromkeys(x.lhs for x in u)), list(dict.fromkeys(x.rhs for x in u))
        self.left_of = {x.bit: f"a{lefts.index(x.lhs)}" for x in u}
        self.right_of = {x.bit: f"b{rights.index(x.rhs)}" for x in u}
        self.left = left.select(*[canonical(left, c).alias(f"a{k}") for k, c in enumerate(lefts)])
        self.right = right.select(*[canonical(right, c).alias(f"b{k}") for k, c in enumerate(rights)])
        self.plain = {"left": self.left, "right": self.right}
        self.size = 0
        self.codes: tuple[DataFrame, DataFrame, int] | None = None
        #: The left vectors with the ids that their codes have.
        self.numbered: DataFrame | None = None
        if distinct:
            self.left, self.right = self.left.distinct(), self.right.distinct()

    def stored(self) -> Sides:
        """Both sides in the shared folder: no executor's loss makes them be read and reduced again.

        A large side that is a mere scan and hardly repeats a vector is read as it is.
        """
        for side, plain in self.plain.items():
            if is_scan(plain):
                rows = plain.count()
                if rows > LARGE and plain.agg(F.approx_count_distinct(F.xxhash64(*plain.columns))).first()[0] > rows / 2:
                    setattr(self, side, plain)
                    continue
            setattr(self, side, written(getattr(self, side), side))
            release(self.spark)
        self.size = self.left.count() + self.right.count()
        return self

    def narrowed(self, active: int) -> Sides:
        """The sides reduced to the columns of active bits, as long as all are used; else these."""
        lefts, rights = ({of[k] for k in bits(active)} for of in (self.left_of, self.right_of))
        if len(lefts) == len(self.left.columns) and len(rights) == len(self.right.columns):
            return self
        out = copy.copy(self)
        self.forget_codes()
        out.codes = out.numbered = None
        for side, names in (("left", lefts), ("right", rights)):
            df = getattr(self, side)
            if len(names) < len(df.columns):
                setattr(out, side, written(df.select(*sorted(names, key=df.columns.index)).distinct(), side))
                forget(df)
        return out

    def forget(self) -> None:
        forget(self.left)
        forget(self.right)
        self.forget_codes()

    def forget_codes(self) -> None:
        for df in (*(self.codes or ())[:2], self.numbered):
            if df is not None:
                forget(df)
        self.codes = self.numbered = None

    def coded(self) -> tuple[DataFrame, DataFrame, int]:
        """Both sides with a number for each value (0: null), the same on both sides, and the bits of a number; made once. On the left also ``_row``, the id of a vector in ``numbered``."""
        if self.codes is None:

            def items(df: DataFrame, names: list[str]) -> DataFrame:
                return df.select("_row", F.posexplode(F.array(*[token(df, c) for c in names])).alias("_c", "_v"))

            self.numbered = with_row_id(self.left, "_row")
            # the id first: beside the generator it would number what that gives
            rights = items(self.right.withColumn("_row", F.monotonically_increasing_id()), self.right.columns)
            lefts = items(self.numbered, self.left.columns)
            values = written(lefts.select("_v").union(rights.select("_v")).where("_v is not null").distinct().withColumn("_id", F.monotonically_increasing_id()), "values")
            part, at = F.shiftright("_id", ID_BITS), F.col("_id").bitwiseAND(F.lit((1 << ID_BITS) - 1))
            # the partitions are dealt by hash and about even, so that their numbers interleave with few gaps
            parts, most = values.agg(F.max(part) + 1, F.max(at) + 1).first()
            # as many values as the data has: never to be broadcast, which the driver would hold them for
            coded = values.select("_v", (at * F.lit(parts or 1) + part + 1).alias("_code")).hint("merge")
            sides = []
            for df, rows, kept in ((self.left, lefts, ["_row"]), (self.right, rights, [])):
                # a null meets no value, and is not sent to meet one
                known = rows.where("_v is not null").join(coded, "_v").select("_row", "_c", "_code").union(rows.where("_v is null").select("_row", "_c", F.lit(0).cast("long")))
                sides.append(written(known.groupBy("_row").agg(*[F.max(F.when(F.col("_c") == k, F.col("_code"))).alias(c) for k, c in enumerate(df.columns)]).select(*df.columns, *kept), "codes"))
            forget(values)
            self.codes = (*sides, max(1, ((parts or 0) * (most or 0)).bit_length()))
        return self.codes

    def _projected(self, mask: int) -> tuple[DataFrame, DataFrame, list[Column]]:
        ks = bits(mask)
        a = self.left.select(*dict.fromkeys(self.left_of[k] for k in ks), *[c for c in self.left.columns if c not in {self.left_of[k] for k in ks}])
        b = self.right.select(*dict.fromkeys(self.right_of[k] for k in ks)).distinct()
        return a, b, [equal(a[self.left_of[k]], b[self.right_of[k]], self.nulls) for k in ks]

    def violators(self, mask: int, limit: int | None = None) -> DataFrame:
        """Left value vectors whose projection on a mask no right vector holds; at most ``limit``, the ones with the smallest hashes of their projections first where that is cheap."""
        if self.nulls == "wildcard":
            return self._wildcard(mask, limit)
        a, b, on = self._projected(mask)
        cond = on[0]
        for t in on[1:]:
            cond = cond & t
        out = a.join(b, cond, "left_anti").select(*self.left.columns)
        return out if limit is None else out.limit(limit)

    def _wildcard(self, mask: int, limit: int | None) -> DataFrame:
        a, b, _ = self._projected(mask)
        ks = bits(mask)
        pattern = F.lit(0).cast("long")
        for at, k in enumerate(ks):
            pattern = pattern + F.when(F.col(self.left_of[k]).isNull(), F.lit(1 << at)).otherwise(F.lit(0))
        a = a.withColumn("_pattern", pattern)
        out = None
        for (p,) in a.select("_pattern").distinct().collect():
            rows = a.where(F.col("_pattern") == p)
            keys = [k for at, k in enumerate(ks) if not p >> at & 1]
            if keys:
                cond = rows[self.left_of[keys[0]]] == b[self.right_of[keys[0]]]
                for k in keys[1:]:
                    cond = cond & (rows[self.left_of[k]] == b[self.right_of[k]])
                part = rows.join(b, cond, "left_anti")
            else:
                part = rows.join(b.select(F.lit(1).alias("_one")).limit(1), F.lit(True), "left_anti")
            part = part.select(*self.left.columns)
            out = part if out is None else out.union(part)
        out = self.left.limit(0) if out is None else out
        return out if limit is None else out.limit(limit)

    def violators_of(self, masks: list[int], limit: int) -> tuple[list[Row], set[int]]:
        """Up to ``limit`` violators for each mask, and the positions of masks that have any."""
        if self.nulls != "wildcard" and self.size > LARGE and (limit == 1 or len(masks) <= FEW):
            rows = []
            for at, m in enumerate(masks):
                rows += self.violators(m, limit).select(*self.left.columns, F.lit(at).alias("_m")).collect()  # at most limit rows
                release(self.spark)
            return rows, {r._m for r in rows}
        if self.nulls != "wildcard" and len(masks) > FEW:
            return self._violators_coded(masks, limit)
        out = None
        for at, m in enumerate(masks):
            part = self.violators(m, limit).select(*self.left.columns, F.lit(at).alias("_m"))
            out = part if out is None else out.union(part)
        rows = out.collect()  # at most limit rows for each of a few masks
        return rows, {r._m for r in rows}

    def invalid(self, masks: list[int]) -> set[int]:
        """The positions of masks that some left vector violates, from one plan whatever their number."""
        if self.nulls == "wildcard" or self.size > LARGE:
            return self.violators_of(masks, 1)[1]
        if not masks:
            return set()
        return {r._m for r in self._lacking(masks).select("_m").distinct().collect()}  # a number for each mask

    def _lacking(self, masks: list[int], rows: bool = False) -> DataFrame:
        """(_m, _w0..): the left projections on each mask that no right vector has; with ``rows`` also the id ``_row`` of a left vector that has it."""
        left, right, width = self.coded()
        words = max(-(-len(bits(m)) // (63 // width)) for m in masks)
        names = ["_m", *[f"_w{k}" for k in range(words)]]
        schema = ", ".join(f"{c} long" for c in names)
        # a left null stays, and in strict mode nothing on the right equals it
        a, b = ([[df.columns.index(of[k]) for k in bits(m)] for m in masks] for df, of in ((left, self.left_of), (right, self.right_of)))
        if rows:
            lefts = left.mapInArrow(_projections(a, width, words, False, left.columns.index("_row")), schema + ", _row long")
        else:
            lefts = left.mapInArrow(_projections(a, width, words, False), schema).distinct()
        rights = right.mapInArrow(_projections(b, width, words, self.nulls == "strict"), schema).distinct()
        return lefts.join(rights.hint("merge"), names, "left_anti")

    def _violators_coded(self, masks: list[int], limit: int) -> tuple[list[Row], set[int]]:
        """A few violators for each of many masks, which are no part of the plan; a vector may stand for several masks, and comes once."""
        slot = F.pmod(F.xxhash64("_row"), F.lit(max(1, min(limit, KEPT))))
        few = self._lacking(masks, True).groupBy("_m", slot.alias("_s")).agg(F.min("_row").alias("_row")).select("_m", "_row").collect()
        if not few:
            return [], set()
        ids = self.spark.createDataFrame([(i,) for i in {r._row for r in few}], "_row long")
        rows = self.numbered.join(F.broadcast(ids), "_row", "left_semi").select(*self.left.columns).collect()
        return rows, {r._m for r in few}

    def families_of(self, batch: list[tuple], active: int) -> list[list[int]]:
        """The agreement masks, of active bits, of each left vector of a small batch with all right vectors: one scan, a small shuffle; of many bits only the maximal ones."""
        schema = ", ".join(f"{c} {t}" for c, t in self.left.dtypes)
        rows = self.spark.createDataFrame([(k, *v) for k, v in enumerate(batch)], f"_row int, {schema}")
        n = len(self.u)
        words = []
        for w in range(-(-n // 63)):
            total = F.lit(0).cast("long")
            for k in [k for k in bits(active) if 63 * w <= k < 63 * (w + 1)]:
                hit = equal(F.col(self.left_of[k]), F.col(self.right_of[k]), self.nulls)
                total = total + F.when(hit, F.lit(1 << (k - 63 * w)).cast("long")).otherwise(F.lit(0).cast("long"))
            words.append(total.alias(f"_w{w}"))
        # the batch is bounded by a parameter
        found = self.right.crossJoin(F.broadcast(rows)).select("_row", *words).distinct()
        if FEW_BITS < len(bits(active)) and n <= NARROW:
            # up to 2 ** n masks for each vector: what comes to the driver are the maximal ones
            found = found.groupBy("_row").applyInPandas(_maximal, "_row int, _w0 long")
        seen = found.collect()
        out: list[set[int]] = [set() for _ in batch]
        for r in seen:
            out[r[0]].add(sum(r[1 + w] << (63 * w) for w in range(len(words))))
        return [sorted(x) for x in out]
