"""Set-similarity join of documents on word shingles by universe partitioning.

Shingle hashes are split into contiguous segments, as many (m) as the size band
asks for.  Two sets whose symmetric difference is at most H differ in at most H
of the m segments, so in one global order of segment contents they share one of
the H + 1 segments that each has first.  The order is by cost: how many documents
have that very segment, empty segments last.  A document needs only as many of
its shared segments as its unshared ones leave of H + 1; most need none.  Sets of
the small bands index every segment and all its one-element deletions instead,
which bear one difference in a segment, so half as many segments do.  Shared
segments give candidates; every link is verified on the whole sets.

Copies of a set are indexed once for each task.  A bucket of candidates is first
verified as a star around the member that is in most buckets.  Buckets whose
members stay in different components are then gone through in groups, cut into
blocks of bounded size: each pair of blocks is one task, which compares members of
different components that share a signature and returns a spanning forest of the
links, so pairs are never rows of a table.

Rows: null or empty text, or no words: an empty set, linked with nothing.  A null
doc_id takes no part in links and keeps a null component.  Rows that
share a doc_id are one node: each links by its own text, and all share a
component.  Extra columns are ignored.  An empty table gives an empty result.
"""

from __future__ import annotations

import functools
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import textblocks as tb
from .components import components
from .shared import forget, partitions, written

WIDTH = 5
#: Up to this size, segments and their one-element deletions are indexed.
SMALL = 24
SLICE_ROWS = 30_000
#: Bits of the map of documents whose sets are wanted (8 MB), and shingles in a block of a task.
BITMAP_BITS = 26
BLOCK_SHINGLES = 300_000


def shingle_sets(column: pa.Array, width: int = WIDTH) -> list[np.ndarray]:
    """The sorted distinct shingle hashes of each text."""
    w = tb.words(column, lower=True)
    run, out = tb.runs(w.hash, width), []
    for a, b in zip(w.first[:-1].tolist(), w.first[1:].tolist(), strict=True):
        if b - a >= width:
            out.append(np.unique(run[a : b - width + 1]))
        elif b > a:
            out.append(tb.runs(w.hash[a:b], b - a) + np.uint64(b - a))
        else:
            out.append(np.zeros(0, dtype=np.uint64))
    return out


def most_different(s: int, y: int, percent: int) -> int:
    """The largest symmetric difference of linked sets of sizes s and y."""
    shared = -(-percent * (s + y) // (100 + percent))
    return s + y - 2 * shared


@functools.cache
def most_in_scheme(s: int, partner: int, percent: int) -> int:
    """The largest symmetric difference of a set of size s and any linked set of at most ``partner``; not always that of the largest."""
    return max(most_different(s, y, percent) for y in range(-(-percent * s // 100), partner + 1))


def schemes(s: int, percent: int) -> list[tuple[int, int]]:
    """(band limit, largest partner) of each segmentation in which a set of this size is indexed."""
    band = 6
    while band < s:
        band *= 2
    largest = 100 * s // percent
    return [(band, min(largest, band))] + ([(2 * band, largest)] if largest > band else [])


@functools.cache
def segments(band: int, percent: int) -> int:
    # the difference depends on the sum of the sizes alone and rises by 1 at most where the sum falls by 1
    most = max(most_different(band, y, percent) for y in range(-(-percent * band // 100), band + 1))
    return (most + 2) // 2 if band <= SMALL else -(-115 * (most + 1) // 100)


def _name(i: np.ndarray, band: int) -> np.ndarray:
    return (np.asarray(i).astype(np.uint64) + np.uint64(1)) * np.uint64(0x9E3779B97F4A7C15) ^ np.uint64(band)


def _places(s: np.ndarray, m: int) -> np.ndarray:
    return (((s >> np.uint64(32)) * np.uint64(m)) >> np.uint64(32)).astype(np.int64)


def signatures(s: np.ndarray, percent: int = 75) -> list[np.ndarray]:
    """The signatures of a sorted set of hashes in each of its schemes."""
    out, mixed = [], tb.mix(s)
    for band, partner in schemes(len(s), percent):
        m = segments(band, percent)
        place = _places(s, m)
        begin = np.flatnonzero(np.diff(place, prepend=-1))
        filled = place[begin]
        content = np.add.reduceat(mixed, begin)
        if band <= SMALL:
            total = np.zeros(m, dtype=np.uint64)
            total[filled] = content
            sig = [tb.mix(total + _name(np.arange(m), band))]
            if most_in_scheme(len(s), partner, percent):
                sig.append(tb.mix(total[place] - mixed + _name(place, band)))
            out.append(np.unique(np.concatenate(sig)))
            continue
        sig = tb.mix(content + _name(filled, band))
        need = min(m, most_in_scheme(len(s), partner, percent) + 1)
        if need > len(sig):
            blank = np.sort(tb.mix(_name(np.setdiff1d(np.arange(m), filled), band)))
            sig = np.concatenate([sig, blank[: need - len(sig)]])
        out.append(sig)
    return out


def spare(s: np.ndarray, percent: int) -> list[int]:
    """For each scheme of a set: how many of its segments may be left out, -1 where none is to be chosen."""
    out = []
    for band, partner in schemes(len(s), percent):
        if band <= SMALL:
            out.append(-1)
            continue
        m = segments(band, percent)
        filled = 1 + int(np.count_nonzero(np.diff(_places(s, m))))
        out.append(max(filled - min(m, most_in_scheme(len(s), partner, percent) + 1), 0))
    return out


def _sizes(percent: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in tb.slices(batch):
                sets = shingle_sets(part.column(1))
                a = [int(x.sum(dtype=np.uint64)) if len(x) else 0 for x in sets]
                b = [int(np.bitwise_xor.reduce(tb.mix(x))) if len(x) else 0 for x in sets]
                left = [(spare(x, percent) + [-1])[:2] if len(x) else [-1, -1] for x in sets]
                yield pa.record_batch([part.column(0), pa.array([len(x) for x in sets], pa.int64()), pa.array(np.array(a, dtype=np.uint64).view(np.int64)), pa.array(np.array(b, dtype=np.uint64).view(np.int64)), pa.array([x[0] for x in left], pa.int32()), pa.array([x[1] for x in left], pa.int32())], names=SIZES_NAMES)

    return run


SIZES = "doc_id long, n_shingles long, fa long, fb long, spare0 int, spare1 int"
SIZES_NAMES = [x.split()[0] for x in SIZES.split(", ")]


def _sets(bits: np.ndarray):
    """The sets of the documents whose bit is set."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            at = batch.column(2).to_numpy() - 1
            batch = batch.filter(pa.array((bits[at >> 3] >> (at & 7)) & 1 == 1))
            for part in tb.slices(batch):
                yield pa.record_batch([part.column(0), pa.array([x.tobytes() for x in shingle_sets(part.column(1))], pa.binary())], names=["doc_id", "shingles"])

    return run


def _narrow(x: np.ndarray) -> bytes:
    """The upper 48 bits; the rest follows from the part."""
    return x.astype("<u8").view(np.uint8).reshape(-1, 8)[:, 2:].tobytes()


def _widen(raw: bytes) -> np.ndarray:
    out = np.zeros((len(raw) // 6, 8), dtype=np.uint8)
    out[:, 2:] = np.frombuffer(raw, dtype=np.uint8).reshape(-1, 6)
    return out.view("<u8").ravel().astype(np.uint64)


def _indexer(parts: int, percent: int):
    def index(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: set[tuple[int, int]] = set()
        for batch in batches:
            for whole in tb.slices(batch):
                for k in range(0, whole.num_rows, SLICE_ROWS):
                    part = whole.slice(k, SLICE_ROWS)
                    sig, at, docs = [], [], []
                    for i, s in zip(part.column(0).to_pylist(), shingle_sets(part.column(1)), strict=True):
                        mark = (int(s.sum(dtype=np.uint64)), len(s))
                        if i is None or not len(s) or mark in seen:
                            continue
                        seen.add(mark)
                        for scheme, x in enumerate(signatures(s, percent)):
                            sig.append(x)
                            at.append(np.full(len(x), 2 * len(docs) + scheme, dtype=np.uint16))
                        docs.append(i)
                    if not docs:
                        continue
                    sig, at, docs = np.concatenate(sig), np.concatenate(at), np.array(docs, dtype=np.int64)
                    to = ((sig & np.uint64(0xFFFF)) % np.uint64(parts)).astype(np.uint16) if parts <= 0xFFFF else (sig % np.uint64(parts)).astype(np.int64)
                    order = np.argsort(to, kind="stable")
                    sig, at, to = sig[order], at[order], to[order].astype(np.int64)
                    cut = np.flatnonzero(np.diff(to, prepend=-1)).tolist() + [len(to)]
                    rows: list[tuple] = []
                    for a, b in zip(cut[:-1], cut[1:], strict=True):
                        # at is in order of documents: the first of each, and steps from one to the next
                        used = np.unique(at[a:b] >> 1)
                        place = np.searchsorted(used, at[a:b] >> 1).astype(np.uint16) * 2 + (at[a:b] & 1)
                        ids = docs[used]
                        rows.append((int(to[a]), _narrow(sig[a:b]), place.astype(np.uint16).tobytes(), np.diff(ids, prepend=0).astype(np.int64).tobytes()))
                    cols = list(zip(*rows, strict=True))
                    kinds = [pa.int32(), pa.binary(), pa.binary(), pa.binary()]
                    yield pa.record_batch([pa.array(c, t) for c, t in zip(cols, kinds, strict=True)], names=["part", "sigs", "at", "docs"])

    return index


def _counted(parts: int):
    """The signatures of a part that several documents have, for each part of documents: signature, number of documents, document, scheme."""

    def run(group: pa.Table) -> pa.Table:
        part = group.column("part")[0].as_py()
        blob = [group.column(k).to_pylist() for k in ("sigs", "at", "docs")]
        sig = _widen(b"".join(blob[0])) | np.uint64(part & 0xFFFF)
        at = [np.frombuffer(x, dtype=np.uint16) for x in blob[1]]
        doc = np.concatenate([np.cumsum(np.frombuffer(d, dtype=np.int64))[a >> 1] for a, d in zip(at, blob[2], strict=True)])
        scheme = (np.concatenate(at) & 1).astype(np.uint8)
        order = np.argsort(sig, kind="stable")
        s = sig[order]
        begin = np.flatnonzero(np.concatenate([[True], s[1:] != s[:-1]]))
        size = np.diff(np.append(begin, len(s)))
        many = np.repeat(size > 1, size)
        count, keep = np.repeat(size, size)[many], order[many]
        sig, doc, scheme = sig[keep], doc[keep], scheme[keep]
        to = (tb.mix(doc.view(np.uint64)) % np.uint64(parts)).astype(np.int64)
        order = np.argsort(to, kind="stable")
        cut = np.flatnonzero(np.diff(to[order], prepend=-1)).tolist() + [len(to)]
        rows = []
        for a, b in zip(cut[:-1], cut[1:], strict=True):
            k = order[a:b]
            rows.append((int(to[k[0]]), sig[k].tobytes(), count[k].astype(np.int32).tobytes(), doc[k].tobytes(), scheme[k].tobytes()))
        cols = list(zip(*rows, strict=True)) if rows else [[]] * 5
        return pa.table([pa.array(c, t) for c, t in zip(cols, [pa.int64()] + [pa.binary()] * 4, strict=True)], names=["home", "sigs", "counts", "docs", "schemes"])

    return run


def _chosen(left: pa.Table, right: pa.Table) -> pa.Table:
    """Of each document's shared signatures, the cheapest that its unshared ones leave of the H + 1 needed."""
    none = pa.table({"sig": pa.array([], pa.int64()), "id": pa.array([], pa.int64())})
    if not left.num_rows:
        return none
    sig, count, doc, scheme = (np.frombuffer(b"".join(left.column(k).to_pylist()), dtype=t) for k, t in (("sigs", np.uint64), ("counts", np.int32), ("docs", np.int64), ("schemes", np.uint8)))
    ids, at = np.unique(right.column("doc_id").to_numpy(), return_index=True)
    spares = np.stack([right.column(k).to_numpy()[at] for k in ("spare0", "spare1")])
    order = np.lexsort((sig, count, scheme, doc))
    sig, doc, scheme = sig[order], doc[order], scheme[order]
    begin = np.flatnonzero(np.concatenate([[True], (doc[1:] != doc[:-1]) | (scheme[1:] != scheme[:-1])]))
    size = np.diff(np.append(begin, len(doc)))
    free = spares[scheme[begin], np.searchsorted(ids, doc[begin])]
    keep = np.where(free < 0, size, np.maximum(size - free, 0))
    mine = np.arange(len(doc)) - np.repeat(begin, size) < np.repeat(keep, size)
    return pa.table({"sig": pa.array(sig[mine].view(np.int64)), "id": pa.array(doc[mine])})


def _shared(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Verify: the number of shared shingles of each pair."""
    for batch in batches:
        a, b = batch.column(2), batch.column(3)
        n = np.zeros(batch.num_rows, dtype=np.int64)
        for k in range(batch.num_rows):
            both = np.concatenate([np.frombuffer(x[k].as_buffer(), dtype=np.uint64) for x in (a, b)])
            both.sort()
            n[k] = np.count_nonzero(both[1:] == both[:-1])
        yield pa.record_batch([batch.column(0), batch.column(1), pa.array(n)], names=["a", "b", "shared"])


def _links(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """The pairs (a, b, na, nb) that link."""
    with_a = pairs.join(sets.select(F.col("doc_id").alias("a"), F.col("shingles").alias("sa")), "a")
    with_b = with_a.join(sets.select(F.col("doc_id").alias("b"), F.col("shingles").alias("sb")), "b")
    shared = with_b.select("a", "b", "sa", "sb").mapInArrow(tb.tidy(_shared), "a long, b long, shared long")
    return shared.join(pairs, ["a", "b"]).where(F.lit(100) * F.col("shared") >= F.lit(percent) * (F.col("na") + F.col("nb") - F.col("shared"))).select("a", "b")


def _candidates(docs: DataFrame, sizes: DataFrame, same: DataFrame, parts: int, percent: int) -> DataFrame:
    """(sig, id, n): the chosen signatures that several different sets have; id is the first doc_id of a set."""
    index = docs.mapInArrow(tb.tidy(_indexer(parts, percent)), "part int, sigs binary, at binary, docs binary")
    shared = index.groupBy("part").applyInArrow(tb.tidy_group(_counted(parts)), "home long, sigs binary, counts binary, docs binary, schemes binary")
    known = sizes.where("doc_id is not null").mapInArrow(tb.tidy(_homes(parts)), "home long, doc_id long, spare0 int, spare1 int")
    chosen = shared.groupBy("home").cogroup(known.groupBy("home")).applyInArrow(tb.tidy_pair(_chosen), "sig long, id long")
    found = chosen.join(same, F.col("id") == F.col("doc_id")).select("sig", F.col("first").alias("id"), "n").distinct()
    several = found.groupBy("sig").count().where("count > 1").select("sig")
    return found.join(several, "sig", "left_semi")


def _homes(parts: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            home = tb.mix(batch.column(0).to_numpy().view(np.uint64)) % np.uint64(parts)
            yield pa.record_batch([pa.array(home.astype(np.int64)), batch.column(0), batch.column(4), batch.column(5)], names=["home", "doc_id", "spare0", "spare1"])

    return run


def _fetched(docs: DataFrame, asked: DataFrame) -> DataFrame:
    """(doc_id, shingles) of the documents asked for.

    A bitmap of fixed size lets through all that are asked for and few others, so
    texts are not shuffled; the join that follows is exact.
    """
    bit = F.pmod(F.xxhash64("doc_id"), F.lit(1 << BITMAP_BITS)) + 1
    maps = asked.select(bit.alias("bit")).groupBy(F.bitmap_bucket_number("bit").alias("n")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("bit")).alias("bits")).collect()
    size = 1 << 12
    bits = np.zeros(1 << (BITMAP_BITS - 3), dtype=np.uint8)
    for r in maps:
        bits[(r.n - 1) * size : r.n * size] = np.frombuffer(bytes(r.bits), dtype=np.uint8)
    rows = docs.where("doc_id is not null").select("doc_id", "text", bit.alias("bit")).mapInArrow(tb.tidy(_sets(bits)), "doc_id long, shingles binary")
    return written(rows.join(asked, "doc_id", "left_semi").dropDuplicates(["doc_id"]), "sets")


def _blocks(percent: int):
    def run(group: pa.Table) -> pa.Table:
        """Components of a pair of blocks that a link joins; one pair for each two that are not yet joined."""
        comp = group.column("c").to_numpy()
        block = group.column("block").to_numpy()
        sets = [np.frombuffer(x.as_buffer(), dtype=np.uint64) for x in group.column("shingles")]
        sigs = [np.array(x, dtype=np.int64) for x in group.column("sigs").to_pylist()]
        n = np.array([len(x) for x in sets])
        side = block == block.min()
        left, right = np.flatnonzero(side), np.flatnonzero(~side if (~side).any() else side)
        may = (comp[left][:, None] != comp[right][None]) & (100 * np.minimum(n[left][:, None], n[right][None]) >= percent * np.maximum(n[left][:, None], n[right][None]))
        may &= _common(sigs, left, right) > 0
        out = []
        count = int(may.sum())
        if count > 20 * len(comp):
            shared = _common(sets, left, right)
            may &= 100 * shared >= percent * (n[left][:, None] + n[right][None] - shared)
            pairs = zip(*np.nonzero(may), strict=True)
        else:
            pairs = ((a, b) for a, b in zip(*np.nonzero(may), strict=True) if _linked(sets[left[a]], sets[right[b]], percent))
        root: dict[int, int] = {}

        def top(x: int) -> int:
            while root.setdefault(x, x) != x:
                root[x] = root[root[x]]
                x = root[x]
            return x

        for a, b in pairs:
            x, y = top(int(comp[left[a]])), top(int(comp[right[b]]))
            if x != y:
                root[x] = y
                out.append((x, y))
        return pa.table({"a": pa.array([x[0] for x in out], pa.int64()), "b": pa.array([x[1] for x in out], pa.int64())})

    return run


def _linked(x: np.ndarray, y: np.ndarray, percent: int) -> bool:
    both = np.concatenate([x, y])
    both.sort()
    shared = np.count_nonzero(both[1:] == both[:-1])
    return 100 * shared >= percent * (len(both) - shared)


def _common(items: list[np.ndarray], left: np.ndarray, right: np.ndarray, columns: int = 1024) -> np.ndarray:
    """How many items each of ``left`` shares with each of ``right``, by products of incidence matrices."""
    size = np.array([len(x) for x in items])
    flat, owner = np.concatenate(items), np.repeat(np.arange(len(items)), size)
    value, at, times = np.unique(flat, return_inverse=True, return_counts=True)
    keep = times[at] > 1
    at, owner = at[keep], owner[keep]
    _, at = np.unique(at, return_inverse=True)
    total = np.zeros((len(left), len(right)), dtype=np.float32)
    order = np.argsort(at, kind="stable")
    at, owner = at[order], owner[order]
    for begin in range(0, int(at[-1]) + 1 if len(at) else 0, columns):
        a, b = np.searchsorted(at, (begin, begin + columns))
        here = np.zeros((len(items), columns), dtype=np.float32)
        here[owner[a:b], at[a:b] - begin] = 1
        total += here[left] @ here[right].T
    return total.astype(np.int64)


def _rest(placed: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Pairs of components of buckets (sig, id, n, c) that links join."""
    heads = placed.groupBy("sig").agg(F.min("id").alias("a"))
    groups = written(components(placed.join(heads, "sig").select("a", F.col("id").alias("b")).distinct()), "groups")
    members = placed.groupBy("id", "n", "c").agg(F.collect_set("sig").alias("sigs")).join(groups, "id").withColumnRenamed("component_id", "g")
    total = members.groupBy("g").agg(F.ceil((F.sum("n") + 1) / BLOCK_SHINGLES).alias("blocks"))
    members = members.join(total, "g").withColumn("block", F.pmod(F.xxhash64("id", F.lit(3)), F.col("blocks")).cast("int"))
    members = members.join(sets, F.col("id") == F.col("doc_id"))
    other = F.explode(F.sequence(F.lit(0), (F.col("blocks") - 1).cast("int")))
    rows = members.select("g", "id", "c", "block", "sigs", "shingles", other.alias("other"))
    rows = rows.withColumns({"lo": F.least("block", "other"), "hi": F.greatest("block", "other")})
    return rows.groupBy("g", "lo", "hi").applyInArrow(tb.tidy_group(_blocks(percent)), "a long, b long")


def _sized(docs: DataFrame, percent: int) -> DataFrame:
    return written(docs.mapInArrow(tb.tidy(_sizes(percent)), SIZES), "sizes")


def near_duplicates(docs: DataFrame, percent: int = 75) -> DataFrame:
    """(doc_id, n_shingles, component_id) for every row of ``docs`` (doc_id, text)."""
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    sizes = _sized(docs, percent)
    if not _sets_of_ids(sizes).where(F.size("sets") > 1).take(1):
        return _near(docs, sizes, percent)
    # ids with several sets: rows get numbers of their own, and rows of one id are tied
    forget(sizes)
    rows = written(docs.select(F.when(F.col("doc_id").isNotNull(), F.monotonically_increasing_id()).alias("row"), "doc_id", "text"), "rows")
    numbered = rows.select(F.col("row").alias("doc_id"), "text")
    named = rows.where("row is not null").select("row", "doc_id")
    ties = named.join(named.groupBy("doc_id").agg(F.min("row").alias("a")), "doc_id").where("row <> a").select("a", F.col("row").alias("b"))
    near = written(_near(numbered, _sized(numbered, percent), percent, ties).withColumnRenamed("doc_id", "row").join(named, "row", "left"), "near")
    low = near.where("row is not null").groupBy("component_id").agg(F.min("doc_id").alias("low"))
    return near.join(low, "component_id", "left").select("doc_id", "n_shingles", F.col("low").alias("component_id"))


def _sets_of_ids(sizes: DataFrame) -> DataFrame:
    return sizes.where("n_shingles > 0 and doc_id is not null").groupBy("doc_id").agg(F.collect_set(F.struct("fa", "fb", F.col("n_shingles").alias("n"))).alias("sets"))


def _near(docs: DataFrame, sizes: DataFrame, percent: int, ties: DataFrame | None = None) -> DataFrame:
    """The same with a set for each doc_id; ``ties`` (a, b) are further links."""
    parts = partitions(docs.sparkSession)
    whole = _sets_of_ids(sizes).select("doc_id", F.explode("sets").alias("x")).select("doc_id", "x.fa", "x.fb", "x.n")
    firsts = whole.groupBy("n", "fa", "fb").agg(F.min("doc_id").alias("first"))
    same = written(whole.join(firsts, ["n", "fa", "fb"]).select("doc_id", "first", "n"), "copies")
    buckets = written(_candidates(docs, sizes, same, parts, percent), "buckets")

    fits = lambda p: p.where(f"100 * least(na, nb) >= {percent} * greatest(na, nb)")
    rank = buckets.groupBy("id").agg(F.count("*").alias("k"))
    heads = buckets.join(rank, "id").groupBy("sig").agg(F.max_by(F.struct("id", "n"), F.struct("k", -F.col("id"))).alias("head"), F.count("*").alias("size")).where("size > 1")
    star = heads.join(buckets, "sig").where("id <> head.id").select(F.least("head.id", "id").alias("a"), F.greatest("head.id", "id").alias("b"), F.when(F.col("head.id") < F.col("id"), F.col("head.n")).otherwise(F.col("n")).alias("na"), F.when(F.col("head.id") < F.col("id"), F.col("n")).otherwise(F.col("head.n")).alias("nb"))
    tested = written(fits(star.distinct()), "pairs")
    sets = _fetched(docs, buckets.select(F.col("id").alias("doc_id")).distinct())
    links = written(_links(tested, sets, percent), "verified")
    if ties is not None:
        first = same.select("doc_id", "first")
        known = ties.join(first.toDF("a", "x"), "a", "left").join(first.toDF("b", "y"), "b", "left")
        links = links.union(known.select(F.coalesce("x", "a"), F.coalesce("y", "b")))
    cc = written(components(links), "components")

    placed = buckets.join(cc, "id", "left").select("sig", "id", "n", F.coalesce("component_id", "id").alias("c"))
    mixed = placed.groupBy("sig").agg(F.min("c").alias("lo"), F.max("c").alias("hi")).where("lo <> hi").select("sig")
    placed = written(placed.join(mixed, "sig", "left_semi"), "placed")
    more = written(_rest(placed, sets, percent), "verified")
    joined = components(more)
    # a document's set, the set's component, and what that one is joined to
    at = same.join(cc.toDF("first", "c"), "first", "left").select("doc_id", F.coalesce("c", "first").alias("c"))
    if ties is not None:  # documents without a set can be tied
        at = at.union(cc.join(same, cc.id == same.doc_id, "left_anti").select("id", "component_id"))
    at = at.join(joined.toDF("c", "j"), "c", "left").select("doc_id", F.coalesce("j", "c").alias("component_id"))
    out = written(at.where("component_id <> doc_id"), "classes")
    for t in (buckets, tested, sets, links, cc, placed, more, same):
        forget(t)
    return sizes.join(out, "doc_id", "left").select("doc_id", "n_shingles", F.coalesce("component_id", "doc_id").alias("component_id"))


def drop_near_duplicates(docs: DataFrame, percent: int = 75) -> DataFrame:
    """The rows of ``docs`` whose doc_id is the smallest of its component; rows with a null doc_id stay."""
    groups = near_duplicates(docs, percent).where("component_id <> doc_id").select("doc_id").distinct()
    return docs.join(groups, "doc_id", "left_anti").select(*docs.columns)


ORACLE = r"""
with recursive w as (
  select doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') as ws from documents),
s as (
  select doc_id, case when len(ws) = 0 then [] when len(ws) < 5 then [array_to_string(ws, ' ')]
    else list_distinct(list_transform(range(1, len(ws) - 3), lambda i: array_to_string(ws[i:i + 4], ' '))) end as sh from w),
n as (select doc_id, len(sh) as n from s),
e as (select doc_id, unnest(sh) as g from s),
p as (select x.doc_id as a, y.doc_id as b, count(*) as k from e x join e y on x.g = y.g and x.doc_id <> y.doc_id group by 1, 2),
l as (select a, b from p join n na on na.doc_id = a join n nb on nb.doc_id = b where 100 * k >= 75 * (na.n + nb.n - k)),
r(a, b) as (select a, b from l union select r.a, l.b from r join l on r.b = l.a)
select n.doc_id, n.n as n_shingles, least(n.doc_id, coalesce((select min(b) from r where r.a = n.doc_id), n.doc_id)) as component_id from n
"""
