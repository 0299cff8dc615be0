"""Maximal inclusions of a growing left side.

The fold is commutative, associative and idempotent, so batches may come in any
order, late or twice.
"""

from __future__ import annotations

import copy
import json
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.query import StreamingQuery

from ..functions import masks
from ..functions.masks import UnaryInclusion
from ..operators import coordinates as co
from ..operators import families as fam
from ..plans.sides import Sides
from ..sources.tables import canonical, forget, with_row_id, written


class StreamingMiner:
    """State: the antichain of all left rows so far, written as one JSON row for each batch id."""

    def __init__(self, right: DataFrame, u: list[UnaryInclusion], state: str, nulls: str = "strict", batch: int = 64) -> None:
        self.u, self.state, self.nulls, self.batch = u, state, nulls, batch
        self.full = (1 << len(u)) - 1
        # the right side is reduced to its distinct vectors once, not in each micro-batch
        self.right = written(right.select(*dict.fromkeys(x.rhs for x in u)).distinct(), "right")

    def current(self, spark: SparkSession) -> list[int]:
        """The state after the highest batch id; masks travel as text."""
        try:
            rows = spark.read.schema("batch long, masks array<string>").json(self.state)
            top = rows.orderBy(F.desc("batch")).limit(1).collect()
        except Exception as missing:  # no state yet
            if "PATH_NOT_FOUND" not in str(missing):
                raise
            return [self.full]
        return [int(m) for m in top[0].masks] if top else [self.full]

    def process(self, rows: DataFrame, batch_id: int) -> None:
        """Fold one micro-batch: only rows that violate the running result are looked at."""
        spark = rows.sparkSession
        running = self.current(spark)
        if rows.take(1):
            sides = Sides(rows, self.right, self.u, self.nulls, distinct=False)
            sides.left = written(sides.left.distinct(), "left")
            try:
                while running:
                    found, bad = sides.violators_of(running, self.batch)
                    if not bad:
                        break
                    vectors = list({repr(v): v for v in (tuple(r[c] for c in sides.left.columns) for r in found)}.values())
                    running = masks.fold((masks.keep_maximal(f) for f in sides.families_of(vectors, self.full)), running)
            finally:
                forget(sides.left)
                sides.forget_codes()
        spark.createDataFrame([(batch_id, [str(m) for m in running])], "batch long, masks array<string>").coalesce(1).write.mode("append").json(self.state)

    def start(self, stream: DataFrame, checkpoint: str, **trigger: object) -> StreamingQuery:
        return stream.writeStream.foreachBatch(self.process).option("checkpointLocation", checkpoint).trigger(**(trigger or {"availableNow": True})).start()


def windowed(left: DataFrame, right: DataFrame, u: list[UnaryInclusion], time: str, length: str, slide: str | None = None, gap: str | None = None, nulls: str = "strict", batch: int = 64) -> DataFrame:
    """(start, end, family): the maximal inclusions of the rows of each tumbling, sliding or session window.

    Tumbling and sliding windows are mined by refinement, all in the same rounds, so no
    coordinates are formed; the driver holds one antichain for each window.
    """
    if not gap:
        return _refined(left, right, u, F.window(time, length, slide) if slide else F.window(time, length), nulls, batch)
    left = with_row_id(left)
    right = with_row_id(right.select(*dict.fromkeys(x.rhs for x in u)).distinct())
    families = fam.row_families(co.agreement_masks(co.coordinates(left, right, u, nulls=nulls), len(u)), left)
    stamp = left.select(F.col("id").alias("i"), F.col(time).alias("t")).join(families, "i")
    # sessions of a stream; each row's session is found first
    sessions = stamp.groupBy(F.session_window("t", gap).alias("w")).agg(F.collect_set("family").alias("fs"))
    return sessions.select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), _folded(F.col("fs"), len(u)).alias("family"))


def _refined(left: DataFrame, right: DataFrame, u: list[UnaryInclusion], window: Column, nulls: str, batch: int) -> DataFrame:
    """Each round, the members of all windows' running results are tested; a window's violators go into its own fold."""
    spark = left.sparkSession
    plain = Sides(left, right, u, nulls).stored()
    inside = copy.copy(plain)
    lefts, vector = list(dict.fromkeys(x.lhs for x in u)), plain.left.columns
    inside.left = left.withColumn("_w", window).select(*[canonical(left, c).alias(v) for c, v in zip(lefts, vector, strict=True)], F.col("_w.start").alias("_start"), F.col("_w.end").alias("_end")).distinct()
    inside.left = written(inside.left, "left")
    kinds = dict(inside.left.dtypes)
    try:
        running = {(r._start, r._end): [(1 << len(u)) - 1] for r in inside.left.select("_start", "_end").distinct().collect()}
        open_ = {(w, m) for w, ms in running.items() for m in ms}
        while open_:
            bad: dict[tuple, set[tuple]] = {}
            for m in sorted({m for _, m in open_}):
                asked = spark.createDataFrame([w for w, x in open_ if x == m], f"_start {kinds['_start']}, _end {kinds['_end']}")
                found = inside.violators(m).join(F.broadcast(asked), ["_start", "_end"], "left_semi")  # one row a window
                few = found.groupBy("_start", "_end", F.pmod(F.xxhash64(*vector), F.lit(4)).alias("_s")).agg(F.min(F.struct(*vector)).alias("_x"))
                for r in few.collect():  # at most 4 rows a window
                    bad.setdefault((r._start, r._end), set()).add(tuple(r._x))
            vectors = list({v for vs in bad.values() for v in vs})
            families = {}
            for k in range(0, len(vectors), batch):
                part = vectors[k : k + batch]
                families |= zip(part, plain.families_of(part, (1 << len(u)) - 1), strict=True)
            before = {(w, m) for w, ms in running.items() for m in ms}
            for w, vs in bad.items():
                running[w] = masks.fold((masks.keep_maximal(families[v]) for v in sorted(vs, key=repr)), running[w])
            open_ = {(w, m) for w, ms in running.items() for m in ms} - before
    finally:
        forget(inside.left)
        plain.forget()
    return spark.createDataFrame([(*w, ms) for w, ms in sorted(running.items())], f"start {kinds['_start']}, end {kinds['_end']}, family array<bigint>")


def _folded(families, n: int):
    @F.pandas_udf("array<bigint>")
    def run(fs: pd.Series) -> pd.Series:
        return fs.map(lambda x: masks.fold(([int(m) for m in f] for f in x), [(1 << n) - 1]))

    return run(families)


def stateful(families: DataFrame, key: str, n: int, idle_ms: int | None = None) -> DataFrame:
    """(key, family) of a stream (key, family array<bigint>): each key's antichain is kept as state and given out when it changes; with ``idle_ms``, the state of a key without rows for so long goes."""
    full = (1 << n) - 1

    def run(k: tuple, parts: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        before = json.loads(state.get[0]) if state.exists else [full]
        now = before
        for part in parts:
            now = masks.fold(([int(m) for m in f] for f in part["family"]), now)
        state.update((json.dumps(now),))
        if idle_ms is not None:
            state.setTimeoutDuration(idle_ms)
        if now != before or before == [full]:
            yield pd.DataFrame({key: [k[0]], "family": [now]})

    kind = dict(families.dtypes)[key]
    return families.groupBy(key).applyInPandasWithState(run, f"{key} {kind}, family array<bigint>", "masks string", "update", "NoTimeout" if idle_ms is None else "ProcessingTimeTimeout")


def without_repeats(stream: DataFrame, keys: list[str], time: str, delay: str) -> DataFrame:
    """A stream whose repeated keys within the watermark go; harmless for the result, and less work."""
    return stream.withWatermark(time, delay).dropDuplicatesWithinWatermark(keys)


def late_rows(query: StreamingQuery) -> int:
    """Rows that watermarks have dropped so far, from the query's progress."""
    return sum(op.numRowsDroppedByWatermark for p in query.recentProgress for op in p.stateOperators)
