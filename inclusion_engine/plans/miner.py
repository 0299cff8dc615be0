"""All maximal inclusions of a pair of tables."""

from __future__ import annotations

import uuid
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import masks
from ..functions.masks import UnaryInclusion
from ..operators import blocks
from ..operators import coordinates as co
from ..operators import families as fam
from ..operators.unary import discover_unary
from ..sources.repository import read_coordinates, read_sides, write_classes, write_coordinates
from ..sources.tables import canonical, forget, shared_folder, with_row_id
from .ledger import Ledger, coordinate_accesses
from .sides import Sides

#: Above this number of coordinates, ``auto`` refines instead of building them.
SMALL_VOLUME = 5e7
BATCH, MOST_BATCH = 16, 256
#: The share of left rows that coordinate strategies fold first; what it leaves inactive is not looked at again.
FIRST_SHARE = 1 / 16


@dataclass
class MiningResult:
    unary: list[UnaryInclusion]
    masks: list[int]
    ledger: Ledger = field(default_factory=Ledger)

    def rows(self) -> list[tuple]:
        return [(m, masks.arity(m), masks.lhs_columns(m, self.unary), masks.rhs_columns(m, self.unary), masks.text_of(m, self.unary)) for m in sorted(self.masks)]

    def to_df(self, spark: SparkSession) -> DataFrame:
        """(mask, arity, lhs, rhs, text); mask is null where it takes more than 63 bits."""
        rows = [(m if m < 2**63 else None, *rest) for m, *rest in self.rows()]
        return spark.createDataFrame(rows, "mask long, arity int, lhs array<string>, rhs array<string>, text string")

    def stats(self) -> dict[str, int]:
        sizes = [masks.arity(m) for m in self.masks]
        top, low = max(sizes, default=0), min(sizes, default=0)
        return {"n_unary": len(self.unary), "n_maximal": len(sizes), "n_max": top, "n_max_count": sizes.count(top), "n_min": low, "n_min_count": sizes.count(low)}

    def implied(self, min_arity: int = 1) -> list[int]:
        return masks.expand(self.masks, min_arity)


def max_inclusions(
    left: DataFrame,
    right: DataFrame,
    unary: list[UnaryInclusion] | None = None,
    strategy: str = "auto",
    min_arity: int = 1,
    nulls: str = "strict",
    repeats: str = "allow",
    prune: bool = True,
    early_exit: bool = True,
    distinct: bool = True,
    same: bool = False,
    batch: int = BATCH,
    budget: int | None = None,
    ledger: Ledger | None = None,
) -> MiningResult:
    """Mine a pair of tables (``same``: one table with itself, identities left out).

    strategy: pairs (coordinates of all rows), distinct (of distinct value vectors; where
    they are many, of classes of rows), repository (these, kept on disk by value with a
    folder for each unary inclusion), refine
    (fold only left vectors that still violate the running result), auto.

    prune: unary inclusions that no member of the running result holds are dropped
    with their columns, or their folders.  early_exit: left rows whose family covers
    the running result are not folded.
    """
    if nulls not in co.NULL_MODES:
        raise ValueError(f"null mode {nulls} is not downward closed or unknown")
    if repeats not in ("allow", "forbid"):
        raise ValueError(f"unknown repeats {repeats}")
    ledger = ledger or Ledger()
    with ledger.phase("unary"):
        u = discover_unary(left, right, nulls=nulls, same=same) if unary is None else unary
    n = len(u)
    ledger.accesses_paper = coordinate_accesses(n)
    if not n:
        return MiningResult(u, [], ledger)
    if strategy == "auto":
        with ledger.phase("estimate"):
            a, b = (_canonical(df, c).distinct().withColumn("id", F.lit(0).cast("long")) for df, c in ((left, [x.lhs for x in u]), (right, [x.rhs for x in u])))
            strategy = "distinct" if co.coordinate_volume(a, b, u) <= SMALL_VOLUME else "refine"
    ledger.method = ledger.method or strategy
    if strategy in ("pairs", "distinct", "repository"):
        found = _by_coordinates(left, right, u, strategy, nulls, prune, early_exit, budget, ledger)
    elif strategy == "refine":
        found = _by_refinement(left, right, u, nulls, prune, early_exit, distinct, batch, budget, ledger)
    else:
        raise ValueError(f"unknown strategy {strategy}")
    if repeats == "forbid":
        found = masks.one_to_one(found, u)
    return MiningResult(u, masks.with_min_arity(found, n, min_arity), ledger)


def _canonical(df: DataFrame, names: list[str]) -> DataFrame:
    return df.select(*[canonical(df, c).alias(c) for c in dict.fromkeys(names)])


def _by_coordinates(left: DataFrame, right: DataFrame, u: list[UnaryInclusion], strategy: str, nulls: str, prune: bool, early_exit: bool, budget: int | None, ledger: Ledger) -> list[int]:
    """All coordinates of the left rows, in two steps: what a share of them leaves inactive is dropped before the rest."""
    n = len(u)
    wide, spark, path = n > masks.NARROW, left.sparkSession, None
    by_value = nulls == "strict" and not wide
    with ledger.phase("coordinates"):
        sides = []
        for df, names in ((left, [x.lhs for x in u]), (right, [x.rhs for x in u])):
            df = _canonical(df, names)
            sides.append(with_row_id(df if strategy == "pairs" else df.distinct()))
        a, b = sides
        ledger.accesses_measured += 2
        if strategy == "repository":
            path = f"{shared_folder(spark)}/coordinates-{uuid.uuid4().hex}"
            if by_value:
                write_classes(co.coordinates(a, b, u, "classes"), path)
            else:
                write_coordinates(co.coordinates(a, b, u, "lists", nulls), path)
            ledger.list_reads += 2 * n
    running = [(1 << n) - 1]
    first = F.pmod(F.xxhash64("id"), F.lit(round(1 / FIRST_SHARE))) == 0
    try:
        for part in (first, ~first) if prune else (F.lit(True),):
            rows, active = a.where(part), 0
            for m in running:
                active |= m
            live = [x for x in u if active >> x.bit & 1]
            if not live:
                break
            with ledger.phase("coordinates"):
                volumes = co.coordinate_volumes(rows, b, live, nulls)
                volume = sum(volumes.values())
                ledger.coordinates += volume
                pairs = families = None
                if path is None:
                    ledger.list_reads += 2 * len(live)
                    if strategy == "pairs" or wide:
                        pairs = co.coordinates(rows, b, live, nulls=nulls)
                    else:
                        families = blocks.families_of_rows(rows, b, live, n, volumes, nulls)
                elif by_value:
                    shared, others = read_sides(spark, path, [x.bit for x in live])
                    # rows that share no value are rows without a match
                    shared = rows.select("id").join(shared, "id", "left")
                    families = blocks.families_of_rows(shared, others, [UnaryInclusion(x.bit, f"c{x.bit}", f"c{x.bit}") for x in live], n, volumes)
                else:
                    lists = read_coordinates(spark, path, [x.bit for x in live])
                    pairs = co.as_pairs(lists.join(rows.select(F.col("id").alias("i")), "i", "left_semi"))
            with ledger.phase("fold"):
                if families is None:
                    families = fam.row_families(co.agreement_masks(pairs, n), rows, wide)
                running, folded = fam.fold_counted(families, n, wide, budget, running, early_exit)
                ledger.rows_folded += folded
                ledger.rounds += 1
                ledger.antichain(len(running))
                ledger.details.append({"step": ledger.rounds, "active": len(live), "columns": len({x.lhs for x in live}) + len({x.rhs for x in live}), "members": len(running), "coordinates": volume})
    finally:
        for side in sides:
            forget(side)
        if path is not None:
            place = spark._jvm.org.apache.hadoop.fs.Path(path)
            place.getFileSystem(spark._jsc.hadoopConfiguration()).delete(place, True)
    return running


def _by_refinement(left: DataFrame, right: DataFrame, u: list[UnaryInclusion], nulls: str, prune: bool, early_exit: bool, distinct: bool, batch: int, budget: int | None, ledger: Ledger) -> list[int]:
    """Members are tested against the data; the vectors that violate one are folded, until none does."""
    active = (1 << len(u)) - 1
    running, confirmed = [active], set()
    base = Sides(left, right, u, nulls, distinct).stored()
    try:
        with ledger.phase("refine"):
            while True:
                asked = [m for m in running if m not in confirmed]
                if not asked:
                    return sorted(running)
                ledger.rounds += 1
                ledger.accesses_measured += len(asked)
                rows, bad = base.violators_of(asked, batch)
                confirmed |= {m for k, m in enumerate(asked) if k not in bad}
                if not bad:
                    return sorted(running)
                vectors = list({tuple(r[c] for c in base.left.columns): None for r in sorted(rows, key=repr)}) if all(_hashable(r) for r in rows) else [tuple(r[c] for c in base.left.columns) for r in rows]
                for k in range(0, len(vectors), MOST_BATCH):
                    families = base.families_of(vectors[k : k + MOST_BATCH], active)
                    ledger.accesses_measured += 1
                    before = [masks.keep_maximal(f) for f in families]
                    ledger.rows_folded += sum(not (early_exit and masks.covered(running, f)) for f in before)
                    running = masks.fold(before, running, budget, early_exit)
                    ledger.antichain(len(running))
                if not running:
                    return []
                left_over = 0
                for m in running:
                    left_over |= m
                if prune and left_over != active:
                    active = left_over
                    base = base.narrowed(active)
                ledger.details.append({"round": ledger.rounds, "active": masks.arity(left_over), "columns": len(base.left.columns) + len(base.right.columns), "members": len(running)})
                batch = min(2 * batch, MOST_BATCH)
    finally:
        base.forget()


def _hashable(row: tuple) -> bool:
    try:
        hash(tuple(row))
    except TypeError:
        return False
    return True


def update_right(families: DataFrame, left: DataFrame, added: DataFrame, u: list[UnaryInclusion], nulls: str = "strict") -> DataFrame:
    """Row families after rows were added on the right: the old families and the new agreement masks, maximal ones only."""
    from ..functions import columns

    masks_of_new = co.agreement_masks(co.coordinates(left, with_row_id(added, "id"), u, nulls=nulls), len(u)).select("i", "mask").distinct().groupBy("i").agg(F.collect_set("mask").alias("new"))
    both = F.concat("family", F.coalesce("new", F.array().cast("array<bigint>")))
    return families.join(masks_of_new, "i", "left").select("i", columns.keep_maximal(both).alias("family"))
