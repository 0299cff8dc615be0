"""Vectorised word hashing over Arrow string columns.

A word is a maximal run of bytes outside ``\\x20 \\x09-\\x0D`` (UTF-8 never uses
these bytes inside a longer code point, so bytes and characters agree).  Texts
are handled in slices of a few megabytes; a longer text is one slice of its own,
never a prefix.  Null texts count as empty.
"""

from __future__ import annotations

import ctypes
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

SLICE_BYTES = 1_500_000
#: Letters, apostrophes and all bytes beyond ASCII: what words of prose are made of.
IS_LETTER = np.zeros(256, dtype=bool)
IS_LETTER[[0x27, *range(0x41, 0x5B), *range(0x61, 0x7B), *range(0x80, 0x100)]] = True
_RANDOM = np.random.default_rng(0x5EED)
_TABLE = _RANDOM.integers(1, 2**63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
IS_SPACE = np.zeros(256, dtype=bool)
IS_SPACE[[0x20, *range(0x09, 0x0E)]] = True
_TABLE[IS_SPACE] = 0
_LOWER = _TABLE.copy()
_LOWER[0x41:0x5B] = _TABLE[0x61:0x7B]
_BASE = np.uint64(0x9E3779B97F4A7C15)
_powers = np.ones(1, dtype=np.uint64)


def powers(n: int) -> np.ndarray:
    """The first ``n`` powers of the base modulo 2**64."""
    global _powers
    if len(_powers) < n:
        step = np.full(max(n, 1024), _BASE, dtype=np.uint64)
        step[0] = 1
        _powers = np.cumprod(step, dtype=np.uint64)
    return _powers[:n]


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective 64-bit finaliser."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


@dataclass
class Words:
    """The words of a slice: byte bounds, hashes, and for each text its first word (one more entry at the end)."""

    buf: np.ndarray
    offsets: np.ndarray
    start: np.ndarray
    end: np.ndarray
    hash: np.ndarray
    first: np.ndarray

    @property
    def counts(self) -> np.ndarray:
        return np.diff(self.first)

    def text_of_word(self) -> np.ndarray:
        return np.repeat(np.arange(len(self.first) - 1), self.counts)


def column_bytes(column: pa.Array | pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
    """The bytes of a string column and the offsets of its rows."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
        column = column.chunk(0) if isinstance(column, pa.ChunkedArray) else column
    if column.null_count:
        column = pc.fill_null(column, "")
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    _, offsets, data = column.buffers()
    offs = np.frombuffer(offsets, dtype=np.int64 if wide else np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    whole = np.frombuffer(data, dtype=np.uint8) if data is not None and data.size else np.zeros(0, dtype=np.uint8)
    return whole[offs[0] : offs[-1]], offs - offs[0]


def slices(batch: pa.RecordBatch, limit: int = SLICE_BYTES) -> Iterator[pa.RecordBatch]:
    """Cut a batch so that each part holds at most ``limit`` text bytes, or one text."""
    if not batch.num_rows:
        return
    lengths = pc.fill_null(pc.binary_length(batch.column(batch.schema.get_field_index("text"))), 0).to_numpy(zero_copy_only=False).astype(np.int64)
    total, begin = np.concatenate([[0], np.cumsum(lengths)]), 0
    while begin < batch.num_rows:
        stop = int(np.searchsorted(total, total[begin] + limit, side="right")) - 1
        stop = min(max(stop, begin + 1), batch.num_rows)
        yield batch.slice(begin, stop - begin)
        begin = stop


def words(column: pa.Array, lower: bool = False, letters: bool = False) -> Words:
    """Find and hash every word of a column; with ``letters``, words end at any other character."""
    buf, offs = column_bytes(column)
    n, texts = len(buf), len(offs) - 1
    if not n:
        none = np.zeros(0, dtype=np.int64)
        return Words(buf, offs, none, none, np.zeros(0, dtype=np.uint64), np.zeros(texts + 1, dtype=np.int64))
    inside = IS_LETTER[buf] if letters else ~IS_SPACE[buf]
    edge = np.zeros(n + 1, dtype=bool)
    edge[offs] = True
    begins = inside.copy()
    begins[1:] &= ~inside[:-1] | edge[1:n]
    ends = inside.copy()
    ends[:-1] &= ~inside[1:] | edge[1:n]
    start, end = np.flatnonzero(begins), np.flatnonzero(ends) + 1
    first = np.searchsorted(start, offs)
    if not len(start):
        return Words(buf, offs, start, end, np.zeros(0, dtype=np.uint64), first)
    span = np.diff(np.append(start, n))
    # what is outside words hashes to 0, so the sum from one start to the next is that of the word alone
    place = np.arange(start[0], n) - np.repeat(start, span)
    width = end - start
    np.minimum(place, np.repeat(width, span), out=place)
    value = (_LOWER if lower else _TABLE)[buf[start[0] :]] * powers(int(width.max()) + 1)[place]
    if letters:
        value *= inside[start[0] :]
    total = np.add.reduceat(value, start - start[0])
    return Words(buf, offs, start, end, mix(total + width.astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93)), first)


def hash_words(items: list[str]) -> np.ndarray:
    """The hashes that ``words`` gives to these words."""
    return np.concatenate([words(pa.array([x])).hash for x in items]) if items else np.zeros(0, dtype=np.uint64)


def prefixes(w: Words, shortest: int, longest: int) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """(length, places, hashes) of the words' first bytes, lower-cased, for each length; where a code point would be cut, a word has none."""
    width, total = w.end - w.start, np.zeros(len(w.start), dtype=np.uint64)
    after = np.append(w.buf, np.uint8(0))
    for k in range(longest):
        at = np.flatnonzero(width > k)
        total[at] += _LOWER[w.buf[w.start[at] + k]] * powers(k + 1)[k]
        if k + 1 >= shortest:
            whole = at[(width[at] == k + 1) | (after[w.start[at] + k + 1] & 0xC0 != 0x80)]
            yield k + 1, whole, mix(total[whole] ^ np.uint64(k + 1))


def runs(h: np.ndarray, length: int) -> np.ndarray:
    """A hash for each run of ``length`` consecutive word hashes (one for each start)."""
    n = len(h) - length + 1
    if n <= 0:
        return np.zeros(0, dtype=np.uint64)
    total = np.zeros(n, dtype=np.uint64)
    for k, p in enumerate(powers(length + 1)[1:]):
        total += h[k : k + n] * p
    return mix(total)


def release() -> None:
    """Give freed memory back: workers stay for later tasks, beside the next ones."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):  # another C library
        pass


def tidy(f: Callable) -> Callable:
    """A function of batches that gives memory back at its end."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        yield from f(batches)
        release()

    return run


def tidy_group(f: Callable) -> Callable:
    """The same for a function of one group."""

    def run(group: pa.Table) -> pa.Table:
        out = f(group)
        release()
        return out

    return run


def tidy_pair(f: Callable) -> Callable:
    """The same for a function of two groups."""

    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        out = f(left, right)
        release()
        return out

    return run
