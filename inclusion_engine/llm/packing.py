"""Packing along a Hilbert curve.

Every document becomes a token sequence and a point: its hashed words, summed
with random signs into few dimensions.  Documents are range-sorted by the Hilbert
key of their points and packed one after another along the curve, so neighbours
in a training sequence have like words.  Each range of the curve is packed by
one task into full sequences; the rest of a range is cut at powers of two, so
that no sequence needs padding.  Where the documents carry the slots of a schedule,
these go before the curve: sequences follow the schedule, and the curve orders the
documents of a slot.

Token ids of a chunk (white space and the word after it) do not depend on what
stands around it under the byte-level tokenizer, so each distinct chunk of a
slice is encoded once; cuts are made only where that is sure.

Rows: null text is empty (one end token).  A null doc_id is kept as null.  Each
repeated row is packed on its own.  Extra columns are ignored.  An empty table
gives an empty result.
"""

from __future__ import annotations

import os
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import textblocks as tb
from .shared import partitions

DIMENSIONS, BITS = 4, 10
TIE_BITS = 63 - DIMENSIONS * BITS
SAMPLE_PER_RANGE = 64
CACHE = 600_000
#: Remembered ids for each remembered chunk, on average, at most.
CACHE_IDS = 8
#: Text bytes that are encoded at once: the arrays of a slice take some 25 times as many.
SLICE = 500_000
#: A slot stands above so many bits of the curve.
SLOT_SHIFT = 32
SLOT_BITS = 20
JOINED = 500
_CHUNK = np.random.default_rng(0xC41).integers(1, 2**63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)


_ALPHA = np.zeros(256, dtype=bool)
_ALPHA[[*range(0x41, 0x5B), *range(0x61, 0x7B)]] = True
_MARK = np.zeros(256, dtype=bool)
_MARK[[c for c in range(0x21, 0x7F) if not chr(c).isalnum()]] = True


def chunk_starts(buf: np.ndarray, offs: np.ndarray, whole: bool = False) -> np.ndarray:
    """Starts of chunks that can be encoded on their own: at white space after anything that is surely not white space and, unless ``whole``, at a mark after a letter."""
    n = len(buf)
    space = tb.IS_SPACE[buf]
    cut = np.zeros(n, dtype=bool)
    if n > 1:
        p1 = buf[:-1]
        p2, p3 = np.concatenate([[0], buf[:-2]]).astype(np.uint8), np.concatenate([[0, 0], buf[:-3]]).astype(np.uint8)[: n - 1]
        # fixed values: the UTF-8 forms of white space beyond ASCII, and control characters
        odd = (p1 < 0x21) | ((p2 == 0xC2) & ((p1 == 0x85) | (p1 == 0xA0))) | ((p3 == 0xE1) & (p2 == 0x9A)) | ((p3 == 0xE2) & ((p2 == 0x80) | (p2 == 0x81))) | ((p3 == 0xE3) & (p2 == 0x80))
        cut[1:] = space[1:] & ~space[:-1] & ~odd
        if not whole:
            cut[1:] |= _MARK[buf[1:]] & _ALPHA[p1]
    at = offs[:-1][np.diff(offs) > 0]
    cut[at] = True
    return np.flatnonzero(cut)


def chunk_hashes(buf: np.ndarray, start: np.ndarray) -> np.ndarray:
    if not len(start):
        return np.zeros(0, dtype=np.uint64)
    span = np.diff(np.append(start, len(buf)))
    place = np.arange(start[0], len(buf)) - np.repeat(start, span)
    total = np.add.reduceat(_CHUNK[buf[start[0] :]] * tb.powers(int(span.max()) + 1)[place], start - start[0])
    return tb.mix(total + span.astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93))


class Encoder:
    """Token ids of whole columns; distinct chunks are remembered up to a bound.

    New chunks that begin with white space and end with a sure non-space are
    encoded joined, and told apart by the byte lengths of their tokens.
    """

    def __init__(self, path: str) -> None:
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        vocabulary = self.tokenizer.get_vocab(with_added_tokens=True)
        added = {t.content for t in self.tokenizer.get_added_tokens_decoder().values()}
        self.added = [t.encode() for t in added]
        self.bytes_of = np.zeros(max(vocabulary.values()) + 1, dtype=np.int64)
        for token, i in vocabulary.items():
            # one character stands for one byte, but for added tokens
            self.bytes_of[i] = len(token.encode()) if token in added else len(token)
        self._clear()

    def _clear(self) -> None:
        self.known, self.entry = np.zeros(0, dtype=np.uint64), np.zeros(0, dtype=np.int64)
        self.begin, self.count, self.ids = np.zeros(0, dtype=np.int64), np.zeros(0, dtype=np.int64), np.zeros(0, dtype=np.uint32)
        self.slot_key, self.slot_entry = np.zeros(1 << SLOT_BITS, dtype=np.uint64), np.full(1 << SLOT_BITS, -1, dtype=np.int64)

    def _encoded(self, chunks: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """The ids of all chunks one after another, and how many each has."""
        alone = [k for k, c in enumerate(chunks) if not (c[0] in b" \t\n\r\x0b\x0c" and 0x21 <= c[-1] < 0x7F)]
        apart = set(alone)
        joined = [k for k in range(len(chunks)) if k not in apart]
        texts = [b"".join(chunks[k] for k in joined[i : i + JOINED]) for i in range(0, len(joined), JOINED)] + [chunks[k] for k in alone]
        ids = [x.ids for x in self.tokenizer.encode_batch_fast([t.decode("utf-8", "replace") for t in texts], add_special_tokens=False)]
        flat = np.fromiter((i for x in ids for i in x), dtype=np.uint32, count=sum(map(len, ids)))
        some = len(texts) - len(alone)
        cut = sum(map(len, ids[:some]))
        ends = np.cumsum(np.fromiter((len(chunks[k]) for k in joined), dtype=np.int64, count=len(joined)))
        upto = np.searchsorted(np.cumsum(self.bytes_of[flat[:cut]]), ends, side="right")
        count = np.zeros(len(chunks), dtype=np.int64)
        count[joined] = np.diff(upto, prepend=0)
        count[alone] = [len(x) for x in ids[some:]]
        order = np.argsort(np.array(joined + alone, dtype=np.int64), kind="stable")
        size = count[joined + alone]
        begin = (np.cumsum(size) - size)[order]
        total = np.cumsum(count)
        return flat[np.arange(len(flat)) - np.repeat(total - count, count) + np.repeat(begin, count)], count

    def _learn(self, hashes: np.ndarray, chunks: list[bytes]) -> None:
        flat, count = self._encoded(chunks)
        known, entry = np.concatenate([self.known, hashes]), np.concatenate([self.entry, len(self.begin) + np.arange(len(hashes))])
        order = np.argsort(known, kind="stable")
        self.known, self.entry = known[order], entry[order]
        self.begin, self.count = np.concatenate([self.begin, len(self.ids) + np.cumsum(count) - count]), np.concatenate([self.count, count])
        self.ids = np.concatenate([self.ids, flat])

    def _entries(self, buf: np.ndarray, start: np.ndarray, h: np.ndarray) -> np.ndarray:
        slot = (h >> np.uint64(64 - SLOT_BITS)).astype(np.int64)
        found = self.slot_entry[slot]
        miss = np.flatnonzero((found < 0) | (self.slot_key[slot] != h))
        if not len(miss):
            return found
        distinct, at, inverse = np.unique(h[miss], return_index=True, return_inverse=True)
        place = np.searchsorted(self.known, distinct)
        new = np.ones(len(distinct), dtype=bool) if not len(self.known) else self.known[np.minimum(place, len(self.known) - 1)] != distinct
        if new.any():
            end, raw = np.append(start[1:], len(buf)), memoryview(buf)
            self._learn(distinct[new], [bytes(raw[start[i] : end[i]]) for i in miss[at[new]].tolist()])
            place = np.searchsorted(self.known, distinct)
        entry = self.entry[place]
        found[miss] = entry[inverse]
        where = (distinct >> np.uint64(64 - SLOT_BITS)).astype(np.int64)
        where, last = np.unique(where, return_index=True)
        self.slot_key[where], self.slot_entry[where] = distinct[last], entry[last]
        return found

    def encode(self, buf: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """The ids of all texts one after another, each text closed by id 0; the number of ids of each text; the hashes of the chunks, and each text's first one."""
        if len(self.known) > CACHE or len(self.ids) > CACHE * CACHE_IDS:
            self._clear()
        raw = buf.tobytes()
        # an added token is matched before words are split, so no cut may fall into one
        start = chunk_starts(buf, offs, any(t in raw for t in self.added))
        h = chunk_hashes(buf, start)
        entry = self._entries(buf, start, h)
        first = np.searchsorted(start, offs)
        ends = first[1:]
        begin, count = np.insert(self.begin[entry], ends, len(self.ids)), np.insert(self.count[entry], ends, 1)
        total = np.cumsum(count)
        flat = np.append(self.ids, np.uint32(0))[np.repeat(begin - total + count, count) + np.arange(total[-1] if len(total) else 0)]
        upto = np.concatenate([[0], total])[np.append(0, ends + np.arange(1, len(offs)))]
        return flat, np.diff(upto), h, first


def hilbert(points: np.ndarray, bits: int) -> np.ndarray:
    """Keys along the Hilbert curve of integer points (n, d), each coordinate below 2**bits: undo the excess work of rotated and reflected cells from the top bit down, then Gray-decode."""
    x = [points[:, k].astype(np.int64).copy() for k in range(points.shape[1])]
    d = len(x)
    q = 1 << (bits - 1)
    while q > 1:
        p = q - 1
        for i in range(d):
            up = (x[i] & q) != 0
            t = np.where(up, 0, (x[0] ^ x[i]) & p)
            x[0] = np.where(up, x[0] ^ p, x[0] ^ t)
            if i:
                x[i] = x[i] ^ t
        q >>= 1
    for i in range(1, d):
        x[i] ^= x[i - 1]
    t, q = np.zeros(len(points), dtype=np.int64), 1 << (bits - 1)
    while q > 1:
        t = np.where(x[d - 1] & q, t ^ (q - 1), t)
        q >>= 1
    key = np.zeros(len(points), dtype=np.int64)
    for b in range(bits - 1, -1, -1):
        for i in range(d):
            key = (key << 1) | (((x[i] ^ t) >> b) & 1)
    return key


def curve_keys(h: np.ndarray, first: np.ndarray, ids: pa.Array) -> np.ndarray:
    """63 bits: the Hilbert key of a text's hashed words (``first``: where each text's begin), then bits of the doc_id, so that equal texts can be cut apart."""
    n = np.maximum(np.diff(first), 1)
    points = np.zeros((len(n), DIMENSIONS), dtype=np.int64)
    for k in range(DIMENSIONS):
        # whole numbers, so that a text's point does not depend on what stands before it
        part = ((h >> np.uint64(8 * k)) & np.uint64(255)).astype(np.int64) * 2 - 255
        total = np.concatenate([[0], np.cumsum(part)])
        mean = (total[first[1:]] - total[first[:-1]]) / n / 148
        points[:, k] = np.minimum((2**BITS / (1 + np.exp(-6 * mean))).astype(np.int64), 2**BITS - 1)
    tie = tb.mix(np.array([0 if i is None else i for i in ids.to_pylist()], dtype=np.int64).view(np.uint64)) >> np.uint64(64 - TIE_BITS)
    return (hilbert(points, BITS) << TIE_BITS) | tie.astype(np.int64)


def _keys(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for part in tb.slices(batch, SLICE):
            buf, offs = tb.column_bytes(part.column(1))
            start = chunk_starts(buf, offs)
            yield pa.record_batch([pa.array(curve_keys(chunk_hashes(buf, start), np.searchsorted(start, offs), part.column(0)))], names=["key"])


def _tokens(path: str, bounds: np.ndarray, ordered: bool = False):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = None
        for batch in batches:
            for part in tb.slices(batch, SLICE):
                encoder = encoder or Encoder(path)
                flat, count, h, first = encoder.encode(*tb.column_bytes(part.column(1)))
                key = curve_keys(h, first, part.column(0))
                if ordered:
                    key = (part.column(2).to_numpy(zero_copy_only=False).astype(np.int64) << SLOT_SHIFT) | (key >> (63 - SLOT_SHIFT))
                wide = encoder.tokenizer.get_vocab_size() > 65536
                size = 4 if wide else 2
                raw = pa.py_buffer(flat.astype(np.uint32 if wide else np.uint16).tobytes())
                offs = np.concatenate([[0], np.cumsum(count) * size]).astype(np.int32)
                ids = pa.Array.from_buffers(pa.binary(), len(count), [None, pa.py_buffer(offs.tobytes()), raw])
                where = pa.array(np.searchsorted(bounds, key, side="right"), pa.int64())
                yield pa.record_batch([part.column(0), pa.array(key), where, pa.array(np.full(len(key), size), pa.int32()), ids], names=["doc_id", "key", "stretch", "size", "ids"])

    return run


PIECES = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"


def _pack(most: int, ordered: bool = False):
    """``ordered``: a stretch's sequences are its own and numbered from it."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = [x.split()[0] for x in PIECES.split(", ")]
        context = TaskContext.get()
        sequence, fill, held, out = (context.partitionId() if context else 0) << 40, 0, [], []

        def table() -> pa.RecordBatch:
            kinds = [pa.int64()] * len(names)
            made = pa.record_batch([pa.array(c, k) for c, k in zip(zip(*out, strict=True), kinds, strict=True)], names=names)
            out.clear()
            return made

        def rest() -> None:
            """What is left over: sequences at powers of two."""
            nonlocal sequence, fill
            while fill:
                room, offset = 1 << (fill.bit_length() - 1), 0
                fill -= room
                while offset < room:
                    d, x, s, k, total = held.pop(0)
                    take = min(k, room - offset)
                    out.append((d, s, take, zlib.crc32(x[:take].astype("<u4").tobytes()), total, sequence, offset))
                    offset += take
                    if take < k:
                        held.insert(0, (d, x[take:], s + take, k - take, total))
                sequence += 1

        stretch = None
        for batch in batches:
            for doc, where, size, raw in zip(batch.column(0).to_pylist(), batch.column(2).to_pylist(), batch.column(3).to_pylist(), batch.column(4), strict=True):
                if ordered and where != stretch:
                    rest()
                    stretch, sequence = where, where << 40
                ids = np.frombuffer(raw.as_buffer(), dtype="<u2" if size == 2 else "<u4")
                at, n = 0, len(ids)
                while at < n:
                    take = min(most - fill, n - at)
                    held.append((doc, ids[at : at + take].copy() if take < n else ids.copy(), at, take, n))
                    at, fill = at + take, fill + take
                    if fill == most:
                        offset = 0
                        for d, x, s, k, total in held:
                            out.append((d, s, k, zlib.crc32(x.astype("<u4").tobytes()), total, sequence, offset))
                            offset += k
                        held.clear()
                        sequence, fill = sequence + 1, 0
                if len(out) >= 20000:
                    yield table()
        rest()
        if out:
            yield table()

    return run


def packed(docs: DataFrame, path: str, most: int = 1024, slot: str | None = None) -> DataFrame:
    """The pieces of all documents (doc_id, text), in sequences of at most ``most`` ids (a power of two).

    ``slot``: a column of slots from 0 to 2 ** 31 - 1, not null; sequence ids then ascend with the slots.
    """
    if most & (most - 1):
        raise ValueError("the sequence length must be a power of two")
    docs = docs.select("doc_id", "text", *([F.col(slot).cast("long").alias("slot")] if slot else []))
    parts = partitions(docs.sparkSession)
    stretches = 4 * parts
    if slot:
        # slots hold about the same text each
        slots = (docs.agg(F.max("slot")).first()[0] or 0) + 1
        bounds = np.unique(np.arange(1, stretches) * slots // stretches) << SLOT_SHIFT
    else:
        every = max(1, docs.count() // (SAMPLE_PER_RANGE * parts))
        # places of the cuts only; all rows are packed
        sample = docs.where(F.pmod(F.xxhash64("doc_id"), F.lit(every)) == 0).mapInArrow(tb.tidy(_keys), "key long").toPandas()["key"].to_numpy()
        bounds = np.unique(np.quantile(sample, np.arange(1, stretches) / stretches, method="nearest")) if len(sample) else np.zeros(0, dtype=np.int64)
    tokens = docs.mapInArrow(tb.tidy(_tokens(path, bounds, bool(slot))), "doc_id long, key long, stretch long, size int, ids binary")
    return tokens.repartition(parts, "stretch").sortWithinPartitions("stretch", "key", "doc_id").mapInArrow(tb.tidy(_pack(most, bool(slot))), PIECES)
