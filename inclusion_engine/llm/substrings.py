"""Exact removal of repeated word passages with compressed FM-indexes.

A passage counts as repeated where a window of WINDOW consecutive words also
starts in a document with a smaller doc_id.  Windows with equal words have the
same smallest WORDS-gram hash, so each maximal run of windows with one such hash
goes to the shard of that hash: equal windows always meet in one shard, and no
document has to be streamed past every shard.  Runs whose hash only one document
has are left at home.  A shard builds an FM-index (suffix order, wavelet matrix
over the transformed text with packed rank directories) over its distinct runs,
streams the same runs backwards through it, and reports for each window that
still matches after WINDOW steps the smallest doc_id in its suffix interval.

Documents travel in groups, and copies of a run inside a group are one entry,
so a passage that a third of all documents share is one entry for each group.

Rows: null or empty text has no words.  A row with a null doc_id keeps all its
words and is nobody's source; rows with the same doc_id are no source for each
other.  Extra columns are ignored.  An empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import textblocks as tb
from .shared import partitions

WINDOW, WORDS = 13, 5
GROUP_DOCS = 1500
NOBODY = np.iinfo(np.int64).max


class Bits:
    """A bit vector with a count for each 64-bit word: rank in constant time, 1.5 bits for each bit."""

    def __init__(self, bits: np.ndarray) -> None:
        packed = np.packbits(bits, bitorder="little")
        self.words = np.frombuffer(np.concatenate([packed, np.zeros(8 + -len(packed) % 8, dtype=np.uint8)]).tobytes(), dtype=np.uint64)
        self.before = np.concatenate([[0], np.cumsum(np.bitwise_count(self.words), dtype=np.int64)[:-1]]).astype(np.int32)

    def rank(self, i: np.ndarray) -> np.ndarray:
        """The number of ones before each position."""
        w = i >> 6
        low = (np.uint64(1) << (i & 63).astype(np.uint64)) - np.uint64(1)
        return self.before[w] + np.bitwise_count(self.words[w] & low)


class FMIndex:
    """Backward search over several word sequences, each closed by its own end mark."""

    def __init__(self, sequences: np.ndarray, lengths: np.ndarray) -> None:
        """``sequences``: the words of all sequences one after another."""
        self.alphabet, symbol = np.unique(sequences, return_inverse=True)
        ends = np.cumsum(lengths) + np.arange(len(lengths))
        text = np.zeros(len(sequences) + len(lengths), dtype=np.int64)
        inside = np.ones(len(text), dtype=bool)
        inside[ends] = False
        text[inside] = symbol + 1
        self.of = np.repeat(np.arange(len(lengths)), lengths + 1)
        self.begin = ends - lengths
        self.order = self._suffixes(text, ends)
        last = text[self.order - 1]
        counts = np.bincount(text, minlength=len(self.alphabet) + 1)
        self.less = np.cumsum(counts) - counts
        self.levels, self.zeros = [], []
        for level in range(int(len(self.alphabet)).bit_length() - 1, -1, -1):
            bit = (last >> level) & 1
            self.levels.append(Bits(bit.astype(np.uint8)))
            self.zeros.append(int(len(bit) - bit.sum()))
            last = np.concatenate([last[bit == 0], last[bit == 1]])

    @staticmethod
    def _suffixes(text: np.ndarray, ends: np.ndarray) -> np.ndarray:
        """Suffix order by doubling; end marks are all different, so no suffix is compared beyond its sequence."""
        n, rank = len(text), text + len(ends)
        rank[ends] = np.arange(len(ends))
        step = 1
        while True:
            key = rank * np.int64(n + len(ends) + 2)
            key[:-step] += rank[step:] + 1
            order = np.argsort(key, kind="stable")
            key = key[order]
            new = np.concatenate([[0], np.cumsum(key[1:] != key[:-1])])
            if new[-1] == n - 1:
                return order
            rank = np.empty(n, dtype=np.int64)
            rank[order] = new
            step *= 2

    def extend(self, low: np.ndarray, high: np.ndarray, symbol: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The suffix intervals after one more word to the left."""
        a, b = low, high
        base = np.zeros(len(symbol), dtype=np.int64)
        top = len(self.levels) - 1
        for k, (bits, zeros) in enumerate(zip(self.levels, self.zeros, strict=True)):
            one = ((symbol >> (top - k)) & 1).astype(bool)
            ra, rb, rs = bits.rank(a), bits.rank(b), bits.rank(base)
            a, b, base = np.where(one, zeros + ra, a - ra), np.where(one, zeros + rb, b - rb), np.where(one, zeros + rs, base - rs)
        first = self.less[symbol]
        return first + a - base, first + b - base

    def intervals(self, starts: np.ndarray, symbols: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray]:
        """For each window ``symbols[s : s + length]``: its suffix interval, or the first one of a single suffix on the way."""
        low, high = np.zeros(len(starts), dtype=np.int64), np.full(len(starts), len(self.order), dtype=np.int64)
        live = np.arange(len(starts))
        for back in range(length - 1, -1, -1):
            low[live], high[live] = self.extend(low[live], high[live], symbols[starts[live] + back])
            live = live[high[live] - low[live] > 1]
            if not len(live):
                break
        return low, high

    def matching_statistics(self, words: np.ndarray) -> np.ndarray:
        """For each end position of a streamed document: the length of its longest match in the index."""
        place = np.searchsorted(self.alphabet, words)
        known = (place < len(self.alphabet)) & (self.alphabet[np.minimum(place, len(self.alphabet) - 1)] == words)
        symbols = np.where(known, place + 1, -1)
        n = len(words)
        low, high, length = np.zeros(n, dtype=np.int64), np.full(n, len(self.order), dtype=np.int64), np.zeros(n, dtype=np.int64)
        live = np.arange(n)
        while len(live):
            at = live - length[live]
            live = live[(at >= 0) & (symbols[np.maximum(at, 0)] > 0)]
            if not len(live):
                break
            a, b = self.extend(low[live], high[live], symbols[live - length[live]])
            go = b > a
            live = live[go]
            low[live], high[live] = a[go], b[go]
            length[live] += 1
        return length


class Runs:
    """The runs of windows with one smallest hash, of a slice of texts."""

    def __init__(self, column: pa.Array) -> None:
        w = self.w = tb.words(column)
        grams = tb.runs(w.hash, WORDS)
        span, low = 1, grams
        wide = WINDOW - WORDS + 1
        while span * 2 <= wide and len(low) > span:
            low = np.minimum(low[:-span], low[span:])
            span *= 2
        if span < wide and len(low) > wide - span:
            low = np.minimum(low[: len(low) - (wide - span)], low[wide - span :])
        count = np.maximum(w.counts - WINDOW + 1, 0)
        text = np.repeat(np.arange(len(count)), count)
        begin = np.cumsum(count) - count
        at = np.arange(len(text)) - np.repeat(begin, count) + np.repeat(w.first[:-1], count)
        low = low[at] if len(at) else np.zeros(0, dtype=np.uint64)
        new = np.ones(len(at), dtype=bool)
        new[1:] = (low[1:] != low[:-1]) | (text[1:] != text[:-1])
        first = np.flatnonzero(new)
        self.start, self.text, self.low = at[first], text[first], low[first]
        self.windows = np.diff(np.append(first, len(at)))

    def take(self, keep: np.ndarray) -> None:
        self.start, self.text, self.low, self.windows = self.start[keep], self.text[keep], self.low[keep], self.windows[keep]

    def contents(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """The words of all runs, their numbers, and a hash of each run."""
        length = self.windows + WINDOW - 1
        begin = np.cumsum(length) - length
        place = np.arange(int(length.sum())) - np.repeat(begin, length)
        # 48 bits name a word
        word = self.w.hash[place + np.repeat(self.start, length)] >> np.uint64(16)
        if not len(length):
            return word, length, np.zeros(0, dtype=np.uint64)
        return word, length, tb.mix(np.add.reduceat(tb.mix(word) * tb.powers(int(length.max()) + 1)[place], begin) + length.astype(np.uint64))


def _isin(values: np.ndarray, known: np.ndarray) -> np.ndarray:
    if not len(known):
        return np.zeros(len(values), dtype=bool)
    return known[np.minimum(np.searchsorted(known, values), len(known) - 1)] == values


def _split(values: np.ndarray, parts: int) -> Iterator[tuple[int, np.ndarray]]:
    to = (values % np.uint64(parts)).astype(np.int64)
    order = np.argsort(to, kind="stable")
    cut = np.flatnonzero(np.diff(to[order], prepend=-1)).tolist() + [len(to)]
    for a, b in zip(cut[:-1], cut[1:], strict=True):
        yield int(to[order[a]]), order[a:b]


def _ids(column: pa.ChunkedArray | pa.Array) -> np.ndarray:
    return np.array([NOBODY if x is None else x for x in column.to_pylist()], dtype=np.int64)


def _texts(table: pa.Table) -> Iterator[pa.RecordBatch]:
    for batch in table.combine_chunks().to_batches():
        yield from tb.slices(batch)


def _lows(parts: int):
    def run(group: pa.Table) -> pa.Table:
        low, doc = [], []
        for part in _texts(group.select(["doc_id", "text"])):
            r = Runs(part.column(1))
            ids = _ids(part.column(0))[r.text]
            low.append(r.low[ids != NOBODY])
            doc.append(ids[ids != NOBODY])
        low, doc = np.concatenate(low), np.concatenate(doc)
        order = np.argsort(low, kind="stable")
        low, doc = low[order], doc[order]
        begin = np.flatnonzero(np.concatenate([[True], low[1:] != low[:-1]])) if len(low) else np.zeros(0, dtype=np.int64)
        several = np.minimum.reduceat(doc, begin) != np.maximum.reduceat(doc, begin) if len(low) else np.zeros(0, dtype=bool)
        low = low[begin]
        grp, rows = group.column("grp")[0].as_py() if group.num_rows else 0, []
        for p, at in _split(low, parts):
            rows.append((p, grp, low[at].tobytes(), several[at].tobytes()))
        cols = list(zip(*rows, strict=True)) if rows else [[], [], [], []]
        return pa.table({"part": pa.array(cols[0], pa.int32()), "grp": pa.array(cols[1], pa.int64()), "lows": pa.array(cols[2], pa.binary()), "several": pa.array(cols[3], pa.binary())})

    return run


def _alive(group: pa.Table) -> pa.Table:
    """Of each group, the hashes that more than one document has."""
    grps, lows = group.column("grp").to_pylist(), [np.frombuffer(x, dtype=np.uint64) for x in group.column("lows").to_pylist()]
    several = np.concatenate([np.frombuffer(x, dtype=bool) for x in group.column("several").to_pylist()])
    every = np.concatenate(lows)
    order = np.argsort(every, kind="stable")
    s = every[order]
    begin = np.flatnonzero(np.concatenate([[True], s[1:] != s[:-1]])) if len(s) else np.zeros(0, dtype=np.int64)
    size = np.diff(np.append(begin, len(s)))
    alive = np.zeros(len(s), dtype=bool)
    alive[order] = np.repeat(size > 1, size)
    alive |= several
    out, at = [], 0
    for g, x in zip(grps, lows, strict=True):
        mine = x[alive[at : at + len(x)]]
        at += len(x)
        if len(mine):
            out.append((g, mine.tobytes()))
    cols = list(zip(*out, strict=True)) if out else [[], []]
    return pa.table({"grp": pa.array(cols[0], pa.int64()), "lows": pa.array(cols[1], pa.binary())})


def _known(table: pa.Table, name: str) -> np.ndarray:
    blobs = table.column(name).to_pylist()
    return np.sort(np.concatenate([np.frombuffer(x, dtype=np.uint64) for x in blobs])) if blobs else np.zeros(0, dtype=np.uint64)


def _narrow(words: np.ndarray) -> bytes:
    return words.astype("<u8").view(np.uint8).reshape(-1, 8)[:, :6].tobytes()


def _wide(raw: bytes) -> np.ndarray:
    out = np.zeros((len(raw) // 6, 8), dtype=np.uint8)
    out[:, :6] = np.frombuffer(raw, dtype=np.uint8).reshape(-1, 6)
    return out.view("<u8").ravel().astype(np.uint64)


ENTRIES = "part int, grp long, words binary, lengths binary, names binary, docs binary"


def _entries(parts: int):
    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        rows, alive = [], _known(right, "lows")
        if left.num_rows and len(alive):
            grp = left.column("grp")[0].as_py()
            found: dict[str, list] = {k: [] for k in ("word", "length", "name", "low", "doc")}
            for part in _texts(left.select(["doc_id", "text"])):
                r, ids = Runs(part.column(1)), _ids(part.column(0))
                r.take(_isin(r.low, alive) & (ids[r.text] != NOBODY))
                word, length, name = r.contents()
                for k, v in zip(found, (word, length, name, r.low, ids[r.text]), strict=True):
                    found[k].append(v)
            word, length, name, low, doc = (np.concatenate(v) for v in found.values())
            distinct, at, inverse = np.unique(name, return_index=True, return_inverse=True)
            least = np.full(len(distinct), NOBODY)
            np.minimum.at(least, inverse, doc)
            begin = np.cumsum(length) - length
            for p, k in _split(low[at], parts):
                n = length[at[k]]
                place = np.arange(int(n.sum())) - np.repeat(np.cumsum(n) - n, n) + np.repeat(begin[at[k]], n)
                rows.append((p, grp, _narrow(word[place]), n.astype(np.int32).tobytes(), distinct[k].tobytes(), least[k].tobytes()))
        cols = list(zip(*rows, strict=True)) if rows else [[]] * 6
        kinds = [pa.int32(), pa.int64()] + [pa.binary()] * 4
        return pa.table([pa.array(c, t) for c, t in zip(cols, kinds, strict=True)], names=[x.split()[0] for x in ENTRIES.split(", ")])

    return run


def first_holders(words: np.ndarray, lengths: np.ndarray, docs: np.ndarray, window: int = WINDOW) -> np.ndarray:
    """For each window of each sequence, the smallest doc of all sequences that hold its words."""
    index = FMIndex(words, lengths)
    count = lengths - window + 1
    seq = np.repeat(np.arange(len(lengths)), count)
    within = np.arange(len(seq)) - np.repeat(np.cumsum(count) - count, count)
    symbols = np.searchsorted(index.alphabet, words) + 1
    starts = (np.cumsum(lengths) - lengths)[seq] + within
    low, high = index.intervals(starts, symbols, window)
    out = docs[seq].copy()
    many = np.flatnonzero(high - low > 1)
    if len(many):
        holder = docs[index.of[index.order]]
        a, at, inverse = np.unique(low[many], return_index=True, return_inverse=True)
        b = high[many][at]
        # intervals of one length are equal or apart
        least = np.minimum.reduceat(np.append(holder, NOBODY), np.stack([a, b], 1).ravel())[::2]
        out[many] = least[inverse]
    return out


def _shard(group: pa.Table) -> pa.Table:
    blob = {k: group.column(k).to_pylist() for k in ("grp", "words", "lengths", "names", "docs")}
    length = np.concatenate([np.frombuffer(x, dtype=np.int32) for x in blob["lengths"]]).astype(np.int64)
    name = np.concatenate([np.frombuffer(x, dtype=np.uint64) for x in blob["names"]])
    doc = np.concatenate([np.frombuffer(x, dtype=np.int64) for x in blob["docs"]])
    word = _wide(b"".join(blob["words"]))
    distinct, at, inverse = np.unique(name, return_index=True, return_inverse=True)
    least = np.full(len(distinct), NOBODY)
    np.minimum.at(least, inverse, doc)
    n = length[at]
    begin = np.cumsum(length) - length
    place = np.arange(int(n.sum())) - np.repeat(np.cumsum(n) - n, n) + np.repeat(begin[at], n)
    first = first_holders(word[place], n, least)
    count = n - WINDOW + 1
    begin = np.cumsum(count) - count
    rows, k = [], 0
    for g, x in zip(blob["grp"], blob["names"], strict=True):
        mine = inverse[k : k + len(x) // 8]
        k += len(mine)
        c = count[mine]
        place = np.arange(int(c.sum())) - np.repeat(np.cumsum(c) - c, c) + np.repeat(begin[mine], c)
        rows.append((g, x, c.astype(np.int32).tobytes(), first[place].tobytes()))
    cols = list(zip(*rows, strict=True))
    return pa.table({"grp": pa.array(cols[0], pa.int64()), "names": pa.array(cols[1], pa.binary()), "counts": pa.array(cols[2], pa.binary()), "holders": pa.array(cols[3], pa.binary())})


RESULT = "doc_id long, n_words long, n_removed long, kept_sha256 string, kept_text string"


def _removed(texts: bool):
    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        name = np.concatenate([np.frombuffer(x, dtype=np.uint64) for x in right.column("names").to_pylist()] or [np.zeros(0, dtype=np.uint64)])
        count = np.concatenate([np.frombuffer(x, dtype=np.int32) for x in right.column("counts").to_pylist()] or [np.zeros(0, dtype=np.int32)]).astype(np.int64)
        holder = np.concatenate([np.frombuffer(x, dtype=np.int64) for x in right.column("holders").to_pylist()] or [np.zeros(0, dtype=np.int64)])
        order = np.argsort(name)
        names, begin = name[order], (np.cumsum(count) - count)[order]
        out: list[tuple] = []
        for part in _texts(left.select(["doc_id", "text"])):
            r, raw = Runs(part.column(1)), part.column(0).to_pylist()
            ids = _ids(part.column(0))
            w = r.w
            gone = np.zeros(len(w.start) + 1, dtype=np.int32)
            if len(names):
                _, _, mine = r.contents()
                r.take(_isin(mine, names))
                _, _, mine = r.contents()
                at = begin[np.searchsorted(names, mine)]
                place = np.arange(int(r.windows.sum())) - np.repeat(np.cumsum(r.windows) - r.windows, r.windows)
                hit = holder[place + np.repeat(at, r.windows)] < np.where(ids == NOBODY, np.iinfo(np.int64).min, ids)[np.repeat(r.text, r.windows)]
                start = (place + np.repeat(r.start, r.windows))[hit]
                np.add.at(gone, start, 1)
                np.add.at(gone, start + WINDOW, -1)
            keep = np.cumsum(gone)[:-1] == 0
            whole = w.buf.tobytes()
            n, cut = w.counts, w.first.tolist()
            for k, doc in enumerate(raw):
                a, b = cut[k], cut[k + 1]
                mine = keep[a:b]
                kept = b" ".join([whole[s:e] for s, e in zip(w.start[a:b][mine].tolist(), w.end[a:b][mine].tolist(), strict=True)])
                out.append((doc, int(n[k]), int(b - a - mine.sum()), hashlib.sha256(kept).hexdigest(), kept.decode() if texts else None))
        cols = list(zip(*out, strict=True)) if out else [[]] * 5
        kinds = [pa.int64()] * 3 + [pa.string()] * 2
        return pa.table([pa.array(c, t) for c, t in zip(cols, kinds, strict=True)], names=[x.split()[0] for x in RESULT.split(", ")])

    return run


def remove_repeated(docs: DataFrame, texts: bool = True) -> DataFrame:
    """(doc_id, n_words, n_removed, kept_sha256, kept_text) of every row of ``docs`` (doc_id, text); kept_text only if asked for."""
    spark = docs.sparkSession
    parts = 4 * partitions(spark)
    groups = max(partitions(spark), -(-docs.count() // GROUP_DOCS))
    # rows without an id are dealt by their text
    dealt = F.when(F.col("doc_id").isNull(), F.xxhash64("text")).otherwise(F.xxhash64("doc_id"))
    rows = docs.select(F.pmod(dealt, F.lit(groups)).alias("grp"), F.col("doc_id").cast("long").alias("doc_id"), "text").repartition(partitions(spark), "grp")
    lows = rows.groupBy("grp").applyInArrow(tb.tidy_group(_lows(parts)), "part int, grp long, lows binary, several binary")
    alive = lows.groupBy("part").applyInArrow(tb.tidy_group(_alive), "grp long, lows binary")
    entries = rows.groupBy("grp").cogroup(alive.groupBy("grp")).applyInArrow(tb.tidy_pair(_entries(parts)), ENTRIES)
    held = entries.groupBy("part").applyInArrow(tb.tidy_group(_shard), "grp long, names binary, counts binary, holders binary")
    return rows.groupBy("grp").cogroup(held.groupBy("grp")).applyInArrow(tb.tidy_pair(_removed(texts)), RESULT)


ORACLE = r"""
with w as (select doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') as ws from documents),
v as (select doc_id, i, hash(array_to_string(ws[i:i + 12], ' ')) as h, array_to_string(ws[i:i + 12], ' ') as s from w, unnest(range(1, greatest(len(ws) - 11, 1))) t(i) where len(ws) >= 13),
f as (select s, min(doc_id) as d from v group by s having count(*) > 1),
g as (select v.doc_id, v.i from v join f on v.s = f.s where f.d < v.doc_id),
c as (select doc_id, list(distinct j) as gone from (select doc_id, i + k as j from g, range(13) r(k)) group by doc_id),
k as (select w.doc_id, len(ws) as n, len(coalesce(gone, [])) as r, [ws[j] for j in range(1, len(ws) + 1) if gone is null or not list_contains(gone, j)] as kept from w left join c on w.doc_id = c.doc_id)
select doc_id, n as n_words, r as n_removed, sha256(array_to_string(kept, ' ')) as kept_sha256 from k
"""
