"""Mixing sources to target weights by fair scheduling, in DataFrame functions only.

Each source's documents, in an order of hashes, are cut into blocks of equal text
length.  With total weight W, block b of a source of weight w is released when the
slots so far give the source b blocks (slot b W / w) and due when they give it b + 1;
at each slot the released block with the earliest deadline runs.  Releases and
deadlines are compared as exact ratios of whole numbers, for weights are not rounded.
At any slot each source is less than one block away from its share.  When a source
has no block left, the rest goes on with its own weights: shares are then those of
the slots and blocks of the sources that are left.  Every document is scheduled
exactly once.

The driver works out the slots of blocks: blocks grow with the table, so that there
are at most MOST_BLOCKS of them and one more for each source, and their slots are a
table of bounded size.  Every document finds its block by sums and its slot by a join.

Ranks inside a source come from two levels (hash ranges, then rows inside a
range), so a source with a third of all rows is spread over all tasks.

Rows: a null source is a source of its own.  The length of a document is n_chars,
at least 1 (also where null).  Ties and repeated rows follow each other in any
order.  Null doc_ids are scheduled like others.  Extra columns stay; one that is
called like a result column of ``scheduled`` is left out there.  An empty table
gives an empty result.  Weights that are not positive raise ValueError.
"""

from __future__ import annotations

import heapq
import math
from collections.abc import Mapping
from fractions import Fraction

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .shared import partitions

#: Up to so many rows, a table of the schedule is broadcast.
BROADCAST_ROWS = 200_000
MOST_BLOCKS = 100_000
BLOCK_CHARS = 65536
TEMPER = 0.5
RESULT = ["lane", "block", "slot", "place", "share", "lag"]
_OWN = "__mixing_"


def whole_weights(weights: Mapping[str, float]) -> dict[str, int]:
    """The weights as whole numbers in exactly the same ratios."""
    if not all(math.isfinite(w) and w > 0 for w in weights.values()):
        raise ValueError("weights have to be positive")
    exact = {s: Fraction(w) for s, w in weights.items()}
    scale = math.lcm(*(x.denominator for x in exact.values())) if exact else 1
    return {s: int(x * scale) for s, x in exact.items()}


def schedule(blocks: Mapping[str, int], weights: Mapping[str, float]) -> list[tuple[str, int, float, float]]:
    """For each slot (source, block, share, lag): which block runs, the source's share of the slots, and what is then owed to it, in blocks."""
    w = whole_weights(weights)
    left = {s: n for s, n in blocks.items() if n > 0}
    # ratios of numbers of so many bits differ by more than 1 / fine
    fine = 1 << (2 * max((w[s].bit_length() for s in left), default=0) + 2)
    done = dict.fromkeys(left, 0)
    total, served = sum(w[s] for s in left), 0
    waiting, released, out = [(0, s) for s in sorted(left)], [], []
    while left:
        while waiting and done[waiting[0][1]] * total <= served * w[waiting[0][1]]:
            _, s = heapq.heappop(waiting)
            heapq.heappush(released, ((done[s] + 1) * fine // w[s], s))
        _, s = heapq.heappop(released)
        b = done[s]
        done[s], served = b + 1, served + 1
        out.append((s, b, w[s] / total, (w[s] * served - done[s] * total) / total))
        if done[s] == left[s]:
            total, served = total - w[s], served - left.pop(s)
        else:
            heapq.heappush(waiting, (done[s] * fine // w[s], s))
    return out


def _scheduled(docs: DataFrame, weights: Mapping[str, float] | None, block_chars: int | None, temper: float) -> DataFrame:
    """``docs`` with the columns of RESULT under own names."""
    spark = docs.sparkSession
    col = lambda name: F.col(_OWN + name)
    size = F.greatest(F.coalesce(F.col("n_chars").cast("long"), F.lit(1)), F.lit(1))
    name = F.coalesce(F.concat(F.lit("s:"), F.col("source")), F.lit("none"))
    ranges = 2 * partitions(spark)
    rows = docs.withColumns({_OWN + "lane": name, _OWN + "size": size, _OWN + "hash": F.xxhash64(F.col("doc_id"), F.lit(9))})
    rows = rows.withColumn(_OWN + "range", F.floor((F.shiftrightunsigned(col("hash"), 32)).cast("double") / float(2**32) * ranges).cast("int"))
    key = [_OWN + "lane", _OWN + "range"]
    sums = rows.groupBy(*key).agg(F.sum(col("size")).alias(_OWN + "n"))
    before = sums.select(*key, F.coalesce(F.sum(col("n")).over(Window.partitionBy(key[0]).orderBy(key[1]).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias(_OWN + "before"))
    totals = {r[0]: r[1] for r in sums.groupBy(key[0]).agg(F.sum(col("n"))).collect()}  # one row a source
    given = {(f"s:{s}" if s is not None else "none"): w for s, w in (weights or {}).items()}
    length = block_chars or max(BLOCK_CHARS, -(-sum(totals.values()) // MOST_BLOCKS))
    slots = schedule({s: -(-n // length) for s, n in totals.items()}, {s: given.get(s, float(n) ** temper) for s, n in totals.items()})
    slot_rows = spark.createDataFrame([(s, b, at, share, lag) for at, (s, b, share, lag) in enumerate(slots)], ", ".join(f"{_OWN}{x}" for x in ("lane string", "block long", "slot long", "share double", "lag double")))
    some = lambda df, n: F.broadcast(df) if n <= BROADCAST_ROWS else df
    order = Window.partitionBy(*key).orderBy(F.shiftrightunsigned(col("hash"), 32), col("hash"), F.col("doc_id"), col("size")).rowsBetween(Window.unboundedPreceding, -1)
    rows = rows.withColumn(_OWN + "inside", F.coalesce(F.sum(col("size")).over(order), F.lit(0)))
    rows = rows.join(some(before, len(totals) * ranges), key)
    rows = rows.withColumn(_OWN + "place", col("inside") + col("before")).withColumn(_OWN + "block", F.floor(col("place") / F.lit(length)).cast("long"))
    return rows.join(some(slot_rows, len(slots)), [_OWN + "lane", _OWN + "block"])


def scheduled(docs: DataFrame, weights: Mapping[str, float] | None = None, block_chars: int | None = None, temper: float = TEMPER) -> DataFrame:
    """``docs`` (doc_id, source, n_chars, ...) with lane, block, slot, place (the text before it inside its source), share and lag.

    ``weights``: target weight of each source; sources without one, and all if it
    is None, get the power ``temper`` of their text length.  ``block_chars``: the
    length of a block; by default BLOCK_CHARS, or more where MOST_BLOCKS ask for it.
    lag is the source's share of the slots up to and with this one, less its blocks.
    """
    rows = _scheduled(docs, weights, block_chars, temper)
    return rows.select(*[F.col(f"`{c}`") for c in docs.columns if c not in RESULT], *[F.col(_OWN + c).alias(c) for c in RESULT])


def mixed(docs: DataFrame, weights: Mapping[str, float] | None = None, block_chars: int | None = None, temper: float = TEMPER, slot: str | None = None) -> DataFrame:
    """The rows of ``docs`` in the order of the schedule, with all their columns; ``slot``: a column for the slot of each row, for stages that deal rows anew."""
    rows = _scheduled(docs, weights, block_chars, temper)
    own = [F.col(_OWN + "slot").alias(slot)] if slot else []
    return rows.orderBy(_OWN + "slot", _OWN + "place", "doc_id").select(*[F.col(f"`{c}`") for c in docs.columns if c != slot], *own)


def deviation(schedule: DataFrame) -> Column:
    """An aggregate of the schedule: the largest distance of a source from its share, in blocks."""
    return F.max(F.abs("lag"))
