"""Vectorised text kernels shared by the Arrow-side operators.

Texts arrive as Arrow string arrays; all work is done on their UTF-8 bytes
with numpy, a few megabytes at a time, so memory is bounded by the slice size
or by the longest single text.  Words are maximal runs of bytes other than
0x20 and 0x09-0x0D; those bytes never occur inside a multi-byte character.
"""

from __future__ import annotations

import ctypes
import functools
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

SLICE_BYTES = 4 << 20
#: Bytes of text that are hashed at once.
_HASH_BYTES = 1 << 19

IS_SPACE = np.zeros(256, dtype=bool)
IS_SPACE[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = True

_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[0x41:0x5B] += 0x20

_BYTE_VALUE = np.random.default_rng(20240229).integers(1, 2**63, 256, dtype=np.uint64)
_BASE = np.uint64(0x9E3779B97F4A7C15)
_BASE_INVERSE = np.uint64(pow(0x9E3779B97F4A7C15, -1, 2**64))
_STEP = np.uint64(0xD1342543DE82EF95)


def mix(x: np.ndarray) -> np.ndarray:
    """Bijective 64-bit finaliser (a new array)."""
    x = x ^ (x >> np.uint64(30))
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


def salted(x: np.ndarray, salt: int) -> np.ndarray:
    return mix(x + np.uint64(salt * 0x9E3779B97F4A7C15 % 2**64))


class _Powers:
    """Powers of the hash base and of its inverse, grown on demand."""

    def __init__(self) -> None:
        self.up = self.down = np.ones(1, dtype=np.uint64)

    def upto(self, n: int) -> tuple[np.ndarray, np.ndarray]:
        if len(self.up) <= n:
            for name, base in (("up", _BASE), ("down", _BASE_INVERSE)):
                steps = np.full(n + 1, base, dtype=np.uint64)
                steps[0] = 1
                setattr(self, name, np.cumprod(steps, dtype=np.uint64))
        return self.up[: n + 1], self.down[: n + 1]

    def shrink(self, n: int) -> None:
        """Forget what only a very long span needed."""
        if len(self.up) > 4 * n:
            self.up, self.down = self.up[: n + 1].copy(), self.down[: n + 1].copy()


_powers = _Powers()


def utf8(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes of all texts end to end, and the offsets of each; null is empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = pc.fill_null(column, "")
    wide = pa.types.is_large_string(column.type)
    _, ends, data = column.buffers()
    if len(column) == 0 or ends is None:
        return np.empty(0, np.uint8), np.zeros(len(column) + 1, np.int64)
    off = np.frombuffer(ends, np.int64 if wide else np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    raw = np.frombuffer(data, np.uint8)[off[0] : off[-1]] if data is not None else np.empty(0, np.uint8)
    return raw, off - off[0]


def slices(batches: Iterator[pa.RecordBatch], column: str = "text", limit: int = SLICE_BYTES) -> Iterator[pa.RecordBatch]:
    """Cut batches so that each has about ``limit`` bytes of text, or one row."""
    for batch in batches:
        _, off = utf8(batch.column(column))
        at, n = 0, batch.num_rows
        while at < n:
            to = max(at + 1, int(np.searchsorted(off, off[at] + limit, side="right")) - 1)
            yield batch.slice(at, to - at)
            at = to
    give_back()


@functools.cache
def _trim():
    """The C library's way to return freed memory, where it has one."""
    try:
        return ctypes.CDLL(None).malloc_trim
    except (OSError, AttributeError):
        return lambda _: None


def give_back() -> None:
    """Return what this worker freed to the system: it may wait long for its next task."""
    pa.default_memory_pool().release_unused()
    _trim()(0)


def lower_ascii(data: np.ndarray) -> np.ndarray:
    return _LOWER[data]


class Words:
    """Word boundaries of a slice: byte starts and ends, and the row of each."""

    def __init__(self, data: np.ndarray, off: np.ndarray):
        self.data, self.off, self.rows = data, off, len(off) - 1
        word = ~IS_SPACE[data]
        first = word.copy()
        first[1:] &= ~word[:-1]
        last = word.copy()
        last[:-1] &= ~word[1:]
        edge = off[(off > 0) & (off < len(data))]
        first[edge] = word[edge]
        last[edge - 1] = word[edge - 1]
        self.start = np.flatnonzero(first)
        self.end = np.flatnonzero(last) + 1
        self.row = np.searchsorted(off[1:], self.start, side="right")
        self.count = np.bincount(self.row, minlength=self.rows)
        self.first = np.concatenate(([0], np.cumsum(self.count)))

    def hashes(self) -> np.ndarray:
        """64-bit hash of each word's bytes."""
        return span_hashes(self.data, self.start, self.end)

    def grams(self, hashes: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
        """Hashes of all ``n``-word windows, and the index of each one's first word."""
        if len(hashes) < n:
            return np.empty(0, np.uint64), np.empty(0, np.int64)
        inside = np.flatnonzero(self.row[n - 1 :] == self.row[: len(self.row) - n + 1])
        acc = np.full(len(inside), n, dtype=np.uint64)
        for j in range(n):
            acc = acc * _STEP + hashes[inside + j]
        return mix(acc), inside

    def sequences(self, hashes: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
        """Hash of the whole word sequence of rows with 1 to ``n - 1`` words; rows."""
        rows = np.flatnonzero((self.count > 0) & (self.count < n))
        acc = self.count[rows].astype(np.uint64)
        for j in range(n - 1):
            on = self.count[rows] > j
            acc[on] = acc[on] * _STEP + hashes[self.first[rows[on]] + j]
        return mix(acc), rows


def span_hashes(data: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """64-bit hash of the bytes of each span; spans ascend and do not overlap.

    Sums of powers are taken over half a megabyte at a time, or one longer span.
    """
    out, i = np.empty(len(start), dtype=np.uint64), 0
    while i < len(start):
        base = start[i]
        j = max(i + 1, int(np.searchsorted(end, base + _HASH_BYTES, side="right")))
        part = data[base : end[j - 1]]
        up, down = _powers.upto(len(part))
        sums = np.zeros(len(part) + 1, dtype=np.uint64)
        np.cumsum(_BYTE_VALUE[part] * up[:-1], out=sums[1:])
        first, last = start[i:j] - base, end[i:j] - base
        out[i:j] = mix((sums[last] - sums[first]) * down[first] + (last - first).astype(np.uint64))
        i = j
    _powers.shrink(_HASH_BYTES)
    return out


def distinct(values: np.ndarray) -> np.ndarray:
    """Sorted distinct values."""
    values = np.sort(values)
    if len(values) < 2:
        return values
    keep = np.empty(len(values), dtype=bool)
    keep[0] = True
    np.not_equal(values[1:], values[:-1], out=keep[1:])
    return values[keep]


def shingle_sets(data: np.ndarray, off: np.ndarray, n: int) -> Iterator[np.ndarray]:
    """For each row the sorted distinct ``n``-word shingle hashes.

    A row of fewer words has its whole sequence as one shingle; a row without
    words has none.  ``data`` is lower-cased (A-Z) first.
    """
    words = Words(lower_ascii(data), off)
    hashes = words.hashes()
    grams, at = words.grams(hashes, n)
    whole, rows = words.sequences(hashes, n)
    short = dict(zip(rows.tolist(), whole))
    bounds = np.searchsorted(at, words.first)
    for row in range(words.rows):
        if row in short:
            yield np.array([short[row]], dtype=np.uint64)
        else:
            yield distinct(grams[bounds[row] : bounds[row + 1]])


def ragged(offsets: np.ndarray, values: np.ndarray, picks: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Concatenate the runs ``values[offsets[p]:offsets[p+1]]``; also run lengths."""
    sizes = offsets[picks + 1] - offsets[picks]
    total = int(sizes.sum())
    ends = np.cumsum(sizes)
    index = np.arange(total, dtype=np.int64) + np.repeat(offsets[picks] - (ends - sizes), sizes)
    return values[index], sizes


def spans(values: np.ndarray, start: np.ndarray, end: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Concatenate the runs ``values[a:b]``; also run lengths."""
    sizes = end - start
    upto = np.cumsum(sizes)
    return values[np.arange(int(sizes.sum()), dtype=np.int64) + np.repeat(start - (upto - sizes), sizes)], sizes
