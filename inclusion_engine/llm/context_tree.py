"""Language-model scores by context-tree weighting over bytes.

Each byte is eight binary decisions; a decision is made in a node named by the
bytes before it (up to DEPTH of them) and the bits of the byte so far.  Every
node has a Krichevsky-Trofimov estimate, and the weighted probability of a node
is half that estimate and half the product over its longer contexts.  Trained on
counts of the whole training part of the corpus, the mixture is then fixed: at a
node, the share of its own estimate in its weighted probability says how much of
the prediction it makes, the rest passes to the longer context.

Counting is distributed: map tasks count (DEPTH + 1)-grams, gram parts (by the
last two bytes before the predicted one, so that whole subtrees are together) sum
them and weight their subtrees from the bottom up; the nodes of the two shortest
contexts are weighted on the driver (at most 256 * 255 rows).  All other nodes stay
in their part: each group of documents sends its distinct grams to the parts of
their contexts and gets their scores back, so no node is dropped and nothing that
grows with the corpus is broadcast.

The base score is an add-one unigram model of words whose counts stay
distributed: they return to each group of documents, never to the driver.

Rows: null text is empty (only its end is scored).  A null doc_id counts as not
held out.  Extra columns are ignored.  Repeated rows count and are scored each.
An empty table gives an empty result.
"""

from __future__ import annotations

import copy
import math
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import textblocks as tb
from .shared import partitions, written

DEPTH = 5
#: Text of a group of documents, which asks for its grams and words together.
GROUP_BYTES = 6_000_000
FLUSH = 3_000_000
ANSWERS = 200_000


def held_out(doc: int | None, modulus: int = 7, remainder: int = 2) -> bool:
    return doc is not None and zlib.crc32(str(doc).encode()) % modulus == remainder


def log_gamma(x: np.ndarray) -> np.ndarray:
    """For x >= 0.5: Stirling's series after eight steps up."""
    low = np.ones_like(x)
    for k in range(8):
        low *= x + k
    y = x + 8
    return (y - 0.5) * np.log(y) - y + 0.5 * math.log(2 * math.pi) + 1 / (12 * y) - 1 / (360 * y**3) - np.log(low)


def log_estimate(zeros: np.ndarray, ones: np.ndarray) -> np.ndarray:
    """The log of the Krichevsky-Trofimov probability of a sequence with these counts."""
    return log_gamma(zeros + 0.5) + log_gamma(ones + 0.5) - log_gamma(zeros + ones + 1) - math.log(math.pi)


def grams(buf: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For each byte of each text and its end (byte 0): itself in the lowest 8 bits, the bytes before it above; and where each text's begin."""
    texts = len(offs) - 1
    padded = np.zeros(len(buf) + DEPTH * (texts + 1), dtype=np.uint8)
    lengths = np.diff(offs)
    padded[np.arange(len(buf)) + DEPTH * (1 + np.repeat(np.arange(texts), lengths))] = buf
    total = padded[DEPTH:].astype(np.uint64)
    for k in range(1, DEPTH + 1):
        total |= padded[DEPTH - k : len(padded) - k].astype(np.uint64) << np.uint64(8 * k)
    keep = np.ones(len(total), dtype=bool)
    # after the end of a text, DEPTH - 1 fillers aren't scored
    ends = offs[1:] + DEPTH * np.arange(texts)
    for k in range(1, DEPTH):
        keep[(ends + k)[ends + k < len(keep)]] = False
    return total[keep], np.concatenate([[0], np.cumsum(lengths + 1)])


def _merged(keys: list[np.ndarray], counts: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    key, count = np.concatenate(keys), np.concatenate(counts)
    order = np.argsort(key, kind="stable")
    key = key[order]
    begin = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]])) if len(key) else np.zeros(0, dtype=np.int64)
    return key[begin], np.add.reduceat(count[order], begin) if len(key) else count


def _counted(values: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    values = np.sort(values)
    begin = np.flatnonzero(np.concatenate([[True], values[1:] != values[:-1]])) if len(values) else np.zeros(0, dtype=np.int64)
    return values[begin], np.diff(np.append(begin, len(values)))


def _deltas(x: np.ndarray) -> bytes:
    """Ascending numbers as steps, the bytes of one weight together."""
    return np.diff(x, prepend=np.uint64(0)).astype("<u8").view(np.uint8).reshape(-1, 8).T.tobytes()


def _undelta(raw: bytes) -> np.ndarray:
    return np.cumsum(np.ascontiguousarray(np.frombuffer(raw, dtype=np.uint8).reshape(8, -1).T).view("<u8").ravel(), dtype=np.uint64)


def _planes(x: np.ndarray) -> bytes:
    """Floats with the bytes of one weight together, which compress better."""
    return x.astype("<f4").view(np.uint8).reshape(-1, 4).T.tobytes()


def _unplanes(raw: bytes) -> np.ndarray:
    return np.ascontiguousarray(np.frombuffer(raw, dtype=np.uint8).reshape(4, -1).T).view("<f4").ravel()


def _part_of(grams: np.ndarray, parts: int) -> np.ndarray:
    """By the two bytes before the predicted one, so that whole subtrees are together."""
    return (tb.mix((grams >> np.uint64(8)) & np.uint64(0xFFFF)) % np.uint64(parts)).astype(np.int64)


def _gram_counts(parts: int, modulus: int, remainder: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keys, counts = [], []

        def flush() -> pa.RecordBatch:
            key, count = _merged(keys, counts)
            keys.clear()
            counts.clear()
            to = _part_of(key, parts)
            order = np.argsort(to, kind="stable")
            cut = np.flatnonzero(np.diff(to[order], prepend=-1)).tolist() + [len(to)]
            rows = [(int(to[order[a]]), _deltas(key[order[a:b]]), count[order[a:b]].astype(np.int32).tobytes()) for a, b in zip(cut[:-1], cut[1:], strict=True)]
            cols = list(zip(*rows, strict=True)) if rows else [[]] * 3
            return pa.record_batch([pa.array(cols[0], pa.int32()), pa.array(cols[1], pa.binary()), pa.array(cols[2], pa.binary())], names=["part", "grams", "counts"])

        for batch in batches:
            for part in tb.slices(batch):
                mine = [not held_out(i, modulus, remainder) for i in part.column(0).to_pylist()]
                if not any(mine):
                    continue
                g, begin = grams(*tb.column_bytes(part.column(1)))
                key, count = _counted(g[np.repeat(mine, np.diff(begin))])
                keys.append(key)
                counts.append(count)
                if sum(map(len, keys)) > FLUSH:
                    keys[:], counts[:] = ([x] for x in _merged(keys, counts))
                    if len(keys[0]) > FLUSH // 2:
                        yield flush()
        if keys:
            yield flush()

    return run


class Nodes:
    """The decisions of one context length: keys (context << 8 | bits so far behind a one), counts of zeros and ones."""

    def __init__(self, symbols: np.ndarray, counts: np.ndarray) -> None:
        """``symbols``: context << 8 | byte."""
        byte, context = symbols & np.uint64(255), symbols & ~np.uint64(255)
        keys, bits = [], []
        for level in range(8):
            keys.append(context | np.uint64(1 << level) | (byte >> np.uint64(8 - level)))
            bits.append((byte >> np.uint64(7 - level)) & np.uint64(1))
        every = np.tile(counts.astype(np.float64), 8)
        self.key, at = np.unique(np.concatenate(keys), return_inverse=True)
        bit = np.concatenate(bits).astype(np.float64)
        self.ones = np.bincount(at, every * bit, len(self.key))
        self.zeros = np.bincount(at, every * (1 - bit), len(self.key))
        self.estimate = log_estimate(self.zeros, self.ones)

    def weigh(self, below: np.ndarray | None) -> None:
        """``below``: the summed log weighted probabilities of the longer contexts, None at the greatest length."""
        self.weighted = self.estimate if below is None else math.log(0.5) + np.logaddexp(self.estimate, below)
        self.share = np.ones(len(self.key)) if below is None else np.exp(np.minimum(math.log(0.5) + self.estimate - self.weighted, 0))

    @property
    def one(self) -> np.ndarray:
        return (self.ones + 0.5) / (self.ones + self.zeros + 1)


def shorten(keys: np.ndarray, depth: int) -> np.ndarray:
    """The keys of nodes with their contexts cut to ``depth`` bytes."""
    return keys & np.uint64((1 << 8 * (depth + 1)) - 1)


def subtree(key: np.ndarray, count: np.ndarray, least: int) -> list[Nodes]:
    """Weighted nodes of the context lengths DEPTH down to ``least``, of grams that hold whole subtrees."""
    out: list[Nodes] = []
    for depth in range(DEPTH, least - 1, -1):
        if depth < DEPTH:
            key, count = _merged([shorten(key, depth)], [count])
        nodes = Nodes(key, count)
        if out:
            at = np.searchsorted(nodes.key, shorten(out[-1].key, depth))
            nodes.weigh(np.bincount(at, out[-1].weighted, len(nodes.key)))
        else:
            nodes.weigh(None)
        out.append(nodes)
    return out


def _summed(group: pa.Table) -> tuple[np.ndarray, np.ndarray]:
    none = np.zeros(0, dtype=np.uint64)
    keys = [_undelta(x) for x in group.column("grams").to_pylist()]
    return _merged([none, *keys], [none.astype(np.int64), *(np.frombuffer(x, dtype=np.int32).astype(np.int64) for x in group.column("counts").to_pylist())])


SHORT = "kind int, keys binary, sums binary"


def _kinds(rows: list[tuple]) -> pa.Table:
    cols = list(zip(*rows, strict=True))
    return pa.table([pa.array(c, t) for c, t in zip(cols, [pa.int32(), pa.binary(), pa.binary()], strict=True)], names=[x.split()[0] for x in SHORT.split(", ")])


def _short(group: pa.Table) -> pa.Table:
    """What the one-byte contexts need of a part: counts of their symbols (kind 0), and the weights below (kind 1)."""
    key, count = _summed(group)
    deep = subtree(key, count, 2)[-1]
    symbol, n = _merged([shorten(key, 1)], [count])
    parent, at = np.unique(shorten(deep.key, 1), return_inverse=True)
    return _kinds([(0, symbol.tobytes(), n.astype(np.int64).tobytes()), (1, parent.tobytes(), np.bincount(at, deep.weighted, len(parent)).tobytes())])


def _short_sums(group: pa.Table) -> pa.Table:
    kind = group.column("kind")[0].as_py()
    key = np.concatenate([np.frombuffer(x, dtype=np.uint64) for x in group.column("keys").to_pylist()])
    value = np.concatenate([np.frombuffer(x, dtype=np.float64 if kind else np.int64) for x in group.column("sums").to_pylist()])
    key, at = np.unique(key, return_inverse=True)
    total = np.zeros(len(key), dtype=value.dtype)
    np.add.at(total, at, value)
    return _kinds([(kind, key.tobytes(), total.tobytes())])


class Model:
    """The fixed mixture: the two shortest contexts, and the longer ones of one part or (``deep`` of all grams) of the whole tree."""

    def __init__(self, symbols: np.ndarray, counts: np.ndarray, parents: np.ndarray, below: np.ndarray) -> None:
        self.deep: dict[int, Nodes] = {}
        one, zero = np.full((2, 1 << 16), 0.5), np.zeros((2, 1 << 16))
        if len(symbols):
            single = Nodes(symbols, counts)
            single.weigh(below[np.searchsorted(parents, single.key)])
            key, count = _merged([shorten(symbols, 0)], [counts])
            empty = Nodes(key, count)
            empty.weigh(np.bincount(np.searchsorted(empty.key, shorten(single.key, 0)), single.weighted, len(empty.key)))
            for depth, nodes in ((0, empty), (1, single)):
                one[depth][nodes.key.astype(np.int64)], zero[depth][nodes.key.astype(np.int64)] = nodes.one, nodes.share
            self.known = [np.isin(np.arange(1 << 16), x.key.astype(np.int64)) for x in (empty, single)]
        else:
            self.known = [np.zeros(1 << 16, dtype=bool)] * 2
        self.one, self.share = one, zero

    def with_nodes(self, tree: list[Nodes]) -> Model:
        """The same with the longer contexts of ``subtree``."""
        out = copy.copy(self)
        out.deep = {d: (x.key, x.one, x.share) for d, x in zip(range(DEPTH, 1, -1), tree, strict=True) if len(x.key)}
        return out

    def log10(self, gram: np.ndarray) -> np.ndarray:
        """log10 of the probability of each gram's last byte after the bytes before it."""
        out = np.zeros(len(gram))
        byte = gram & np.uint64(255)
        for level in range(8):
            bits = np.uint64(1 << level) | (byte >> np.uint64(8 - level))
            whole = (gram & ~np.uint64(255)) | bits
            rest, mixed, last, alive = np.ones(len(gram)), np.zeros(len(gram)), np.full(len(gram), 0.5), np.ones(len(gram), dtype=bool)
            for depth in range(DEPTH + 1):
                key = shorten(whole, depth)
                if depth < 2:
                    at = key.astype(np.int64)
                    found, one, share = self.known[depth][at], self.one[depth][at], self.share[depth][at]
                elif depth in self.deep:
                    nodes, one, share = self.deep[depth]
                    at = np.minimum(np.searchsorted(nodes, key), len(nodes) - 1)
                    found, one, share = nodes[at] == key, one[at], share[at]
                else:
                    break
                alive &= found
                mixed += np.where(alive, rest * share * one, 0)
                last = np.where(alive, one, last)
                rest = np.where(alive, rest * (1 - share), rest)
            p = np.clip(mixed + rest * last, 1e-9, 1 - 1e-9)
            out += np.log10(np.where(((byte >> np.uint64(7 - level)) & np.uint64(1)) == 1, p, 1 - p))
        return out


def _counts(docs: DataFrame, parts: int, modulus: int, remainder: int) -> DataFrame:
    return docs.select("doc_id", "text").mapInArrow(tb.tidy(_gram_counts(parts, modulus, remainder)), "part int, grams binary, counts binary")


def _shortest(counts: DataFrame) -> Model:
    """The mixture without the contexts of two bytes and more."""
    sums = counts.groupBy("part").applyInArrow(tb.tidy_group(_short), SHORT).groupBy("kind").applyInArrow(tb.tidy_group(_short_sums), SHORT)
    held = {r.kind: (bytes(r["keys"]), bytes(r["sums"])) for r in sums.collect()}  # two rows of at most 2**16 entries
    (symbols, n), (parents, below) = (held.get(k, (b"", b"")) for k in (0, 1))
    return Model(np.frombuffer(symbols, np.uint64), np.frombuffer(n, np.int64), np.frombuffer(parents, np.uint64), np.frombuffer(below, np.float64))


def trained(docs: DataFrame, modulus: int = 7, remainder: int = 2) -> Model:
    """The whole mixture learnt from the rows of ``docs`` (doc_id, text) that are not held out, in the driver's memory: for small tables; ``scores`` does not call it."""
    counts = _counts(docs, partitions(docs.sparkSession), modulus, remainder)
    return _shortest(counts).with_nodes(subtree(*_summed(counts.toArrow()), 2))


def _distinct_grams(table: pa.Table, parts: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The distinct grams of a group, their order by part, and the part of each in that order."""
    keys = [_counted(grams(*tb.column_bytes(part.column(1)))[0])[0] for part in _texts(table)]
    key = _counted(np.concatenate([np.zeros(0, dtype=np.uint64), *keys]))[0]
    to = _part_of(key, parts)
    order = np.argsort(to, kind="stable")
    return key, order, to[order]


def _asked(parts: int):
    def run(group: pa.Table) -> pa.Table:
        key, order, to = _distinct_grams(group, parts)
        cut, grp = np.flatnonzero(np.diff(to, prepend=-1)).tolist() + [len(to)], group.column("grp")[0].as_py()
        rows = [(int(to[a]), grp, _deltas(key[order[a:b]])) for a, b in zip(cut[:-1], cut[1:], strict=True)]
        cols = list(zip(*rows, strict=True)) if rows else [[]] * 3
        return pa.table([pa.array(c, t) for c, t in zip(cols, (pa.int32(), pa.int64(), pa.binary()), strict=True)], names=["part", "grp", "asked"])

    return run


ANSWERED = "grp long, part int, words binary, counts binary"


def _answered(model):
    """Back to each group: the scores of its grams of one part, in their order."""

    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        groups = right.column("grp").to_pylist()
        asked = [_undelta(x) for x in right.column("asked").to_pylist()]
        rows = []
        if groups:
            key, _ = _counted(np.concatenate(asked))
            whole = model.value.with_nodes(subtree(*_summed(left), 2))
            value = np.concatenate([whole.log10(key[k : k + ANSWERS]) for k in range(0, len(key), ANSWERS)])
            part = right.column("part")[0].as_py()
            rows = [(g, part, b"", _planes(value[np.searchsorted(key, x)])) for g, x in zip(groups, asked, strict=True)]
        cols = list(zip(*rows, strict=True)) if rows else [[]] * 4
        return pa.table([pa.array(c, t) for c, t in zip(cols, (pa.int64(), pa.int32(), pa.binary(), pa.binary()), strict=True)], names=[x.split()[0] for x in ANSWERED.split(", ")])

    return run


END = np.uint64(0xE0D)


def _texts(table: pa.Table) -> Iterator[pa.RecordBatch]:
    for batch in table.select(["doc_id", "text"]).combine_chunks().to_batches():
        yield from tb.slices(batch)


def _word_counts(parts: int, modulus: int, remainder: int):
    def run(group: pa.Table) -> pa.Table:
        keys, counts = [], []
        for part in _texts(group):
            w = tb.words(part.column(1), lower=True)
            mine = np.array([not held_out(i, modulus, remainder) for i in part.column(0).to_pylist()], dtype=bool)
            trains = np.repeat(mine, w.counts)
            seen, n = _counted(w.hash[trains])
            other, _ = _counted(w.hash[~trains])
            keys += [seen, other, np.array([END])]
            counts += [n, np.zeros(len(other), dtype=np.int64), np.array([int(mine.sum())])]
        key, count = _merged(keys, counts)
        to = (key % np.uint64(parts)).astype(np.int64)
        order = np.argsort(to, kind="stable")
        cut = np.flatnonzero(np.diff(to[order], prepend=-1)).tolist() + [len(to)]
        grp = group.column("grp")[0].as_py()
        rows = [(int(to[order[a]]), grp, key[order[a:b]].tobytes(), count[order[a:b]].astype(np.int64).tobytes()) for a, b in zip(cut[:-1], cut[1:], strict=True)]
        cols = list(zip(*rows, strict=True))
        return pa.table([pa.array(c, t) for c, t in zip(cols, (pa.int32(), pa.int64(), pa.binary(), pa.binary()), strict=True)], names=["part", "grp", "words", "counts"])

    return run


def _totals(group: pa.Table) -> pa.Table:
    """Back to each group: the training counts of its words; to group -1: how many words and tokens this part has."""
    words = [np.frombuffer(x, dtype=np.uint64) for x in group.column("words").to_pylist()]
    key, at = np.unique(np.concatenate(words), return_inverse=True)
    total = np.zeros(len(key), dtype=np.int64)
    np.add.at(total, at, np.concatenate([np.frombuffer(x, dtype=np.int64) for x in group.column("counts").to_pylist()]))
    rows, k = [(-1, b"", np.array([total.sum(), np.count_nonzero(total)]).tobytes())], 0
    for g, w in zip(group.column("grp").to_pylist(), words, strict=True):
        rows.append((g, w.tobytes(), total[at[k : k + len(w)]].tobytes()))
        k += len(w)
    cols = list(zip(*rows, strict=True))
    return pa.table([pa.array(c, t) for c, t in zip(cols, (pa.int64(), pa.binary(), pa.binary()), strict=True)], names=["grp", "words", "counts"])


def _sums(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        both = np.array([np.frombuffer(x, dtype=np.int64) for x in batch.column(0).to_pylist()], dtype=np.int64).reshape(-1, 2)
        yield pa.record_batch([pa.array(both[:, 0]), pa.array(both[:, 1])], names=["tokens", "words"])


SCORED = "doc_id long, held_out boolean, n_tokens long, n_known long, log_counts double, score double"


def _scored(parts: int, modulus: int, remainder: int):
    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        place = right.column("part").to_numpy()
        right, answers = right.filter(pa.array(place < 0)), right.filter(pa.array(place >= 0)).sort_by("part").column("counts").to_pylist()
        gram, by_part, _ = _distinct_grams(left, parts)
        value = np.zeros(len(gram))
        value[by_part] = np.concatenate([np.zeros(0, dtype=np.float32), *(_unplanes(x) for x in answers)])
        key = np.concatenate([np.frombuffer(x, dtype=np.uint64) for x in right.column("words").to_pylist()] or [np.zeros(0, dtype=np.uint64)])
        count = np.concatenate([np.frombuffer(x, dtype=np.int64) for x in right.column("counts").to_pylist()] or [np.zeros(0, dtype=np.int64)])
        order = np.argsort(key)
        key, count = key[order], count[order]
        out = []
        for part in _texts(left):
            ids = part.column(0).to_pylist()
            w = tb.words(part.column(1), lower=True)
            c = count[np.searchsorted(key, w.hash)]
            end = int(count[np.searchsorted(key, END)])
            known = np.concatenate([[0], np.cumsum(c > 0)])
            logs = np.concatenate([[0.0], np.cumsum(np.log10(c + 1.0))])
            a, b = w.first[:-1], w.first[1:]
            g, begin = grams(*tb.column_bytes(part.column(1)))
            score = np.add.reduceat(value[np.searchsorted(gram, g)], begin[:-1])
            out.append(pa.table([part.column(0), pa.array([held_out(i, modulus, remainder) for i in ids]), pa.array(b - a + 1), pa.array(known[b] - known[a] + (end > 0)), pa.array(logs[b] - logs[a] + math.log10(end + 1)), pa.array(score)], names=[x.split()[0] for x in SCORED.split(", ")]))
        return pa.concat_tables(out) if out else pa.table([pa.array([], t) for t in (pa.int64(), pa.bool_(), pa.int64(), pa.int64(), pa.float64(), pa.float64())], names=[x.split()[0] for x in SCORED.split(", ")])

    return run


def scores(docs: DataFrame, modulus: int = 7, remainder: int = 2) -> DataFrame:
    """(doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score) of every row of ``docs`` (doc_id, text)."""
    spark = docs.sparkSession
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    n = partitions(spark)
    learnt = written(_counts(docs, n, modulus, remainder), "grams")
    model = spark.sparkContext.broadcast(_shortest(learnt))  # of fixed size
    size = docs.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    groups = max(n, -(-size // GROUP_BYTES))
    # rows without an id are dealt by their text
    dealt = F.when(F.col("doc_id").isNull(), F.xxhash64("text")).otherwise(F.xxhash64("doc_id"))
    rows = docs.select(F.pmod(dealt, F.lit(groups)).alias("grp"), "doc_id", "text").repartition(n, "grp")
    counts = rows.groupBy("grp").applyInArrow(tb.tidy_group(_word_counts(n, modulus, remainder)), "part int, grp long, words binary, counts binary")
    totals = counts.groupBy("part").applyInArrow(tb.tidy_group(_totals), "grp long, words binary, counts binary")
    whole = totals.where("grp = -1").select("counts").mapInArrow(tb.tidy(_sums), "tokens long, words long").agg(F.coalesce(F.sum("tokens"), F.lit(0)).alias("train_tokens"), F.coalesce(F.sum("words"), F.lit(0)).alias("words"))
    asked = rows.groupBy("grp").applyInArrow(tb.tidy_group(_asked(n)), "part int, grp long, asked binary")
    answered = learnt.groupBy("part").cogroup(asked.groupBy("part")).applyInArrow(tb.tidy_pair(_answered(model)), ANSWERED)
    both = totals.where("grp >= 0").select("grp", F.lit(-1).alias("part"), "words", "counts").union(answered)
    out = rows.groupBy("grp").cogroup(both.groupBy("grp")).applyInArrow(tb.tidy_pair(_scored(n, modulus, remainder)), SCORED)
    base = F.col("log_counts") - F.col("n_tokens") * F.log10((F.col("train_tokens") + F.col("words") + 1).cast("double"))
    return out.crossJoin(F.broadcast(whole)).select("doc_id", "held_out", "n_tokens", "n_known", "train_tokens", base.alias("base_score"), "score")  # whole is one row
