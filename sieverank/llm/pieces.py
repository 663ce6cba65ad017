"""Cutting texts into pieces whose tokens do not depend on their neighbours.

The pre-tokenizers served here never let a token span certain borders next to
ASCII white space.  Cutting there turns encoding into a lookup: each distinct
piece of a slice of texts is encoded once, and a text's ids are the pieces' runs
laid end to end.  Texts with characters that could move a
border (white space outside ASCII, strings of added tokens) are told apart so
that the caller can encode them whole.
"""

from __future__ import annotations

from collections.abc import Callable, Iterable

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

from . import kernel

#: Characters outside 0x20 and 0x09-0x0D that count as white space somewhere.
ODD_SPACE = "[\\x1c-\\x1f\\x{85}\\x{a0}\\x{1680}\\x{180e}\\x{2000}-\\x{200b}\\x{2028}\\x{2029}\\x{202f}\\x{205f}\\x{3000}\\x{feff}]"

SLICE_BYTES = 4 << 20


def irregular(column: pa.Array, added: Iterable[str]) -> np.ndarray:
    """Rows that must be encoded whole."""
    flags = pc.match_substring_regex(column, ODD_SPACE)
    for token in added:
        flags = pc.or_(flags, pc.match_substring(column, token))
    return pc.fill_null(flags, False).to_numpy(zero_copy_only=False)


def _strings(data: np.ndarray, bounds: np.ndarray) -> pa.Array:
    """Consecutive pieces of ``data`` as a string array."""
    if len(bounds) and bounds[-1] >= 2**31:
        raise ValueError("a slice of text over 2 GB")
    return pa.StringArray.from_buffers(len(bounds) - 1, pa.py_buffer(bounds.astype(np.int32)), pa.py_buffer(np.ascontiguousarray(data)))


def spaced_pieces(data: np.ndarray, off: np.ndarray) -> tuple[pa.Array, np.ndarray]:
    """Pieces that cover the text, and their row: a space stays with the word after it.

    Other white space before a word is cut into its last character and the rest.
    """
    if not len(data):
        return pa.array([], pa.string()), np.empty(0, np.int64)
    space = kernel.IS_SPACE[data]
    start = np.zeros(len(data), dtype=bool)
    start[1:] = ~space[1:] & space[:-1] & (data[:-1] != 0x20)
    before = np.empty(len(data), dtype=bool)
    before[0], before[1:] = False, ~space[:-1]
    after = np.empty(len(data), dtype=bool)
    after[-1], after[:-1] = False, ~space[1:]
    inner = off[(off > 0) & (off < len(data))]
    after[inner - 1] = False
    start |= space & (before | after)
    start[off[:-1][off[:-1] < len(data)]] = True
    at = np.flatnonzero(start)
    row = np.searchsorted(off[1:], at, side="right")
    return _strings(data, np.append(at, len(data))), row


def bare_pieces(data: np.ndarray, off: np.ndarray) -> tuple[pa.Array, np.ndarray]:
    """Words without the white space around them, and their row."""
    words = kernel.Words(data, off)
    if not len(words.start):
        return pa.array([], pa.string()), words.row
    bounds = np.empty(2 * len(words.start) + 1, dtype=np.int64)
    bounds[0:-1:2], bounds[1::2], bounds[-1] = words.start, words.end, len(data)
    odd = pa.array(np.arange(0, 2 * len(words.start), 2))
    return _strings(data, bounds).take(odd), words.row


class _Growing:
    """An array that is appended to in place."""

    def __init__(self, kind):
        self.held, self.n = np.empty(1024, dtype=kind), 0

    def add(self, values: np.ndarray) -> None:
        if self.n + len(values) > len(self.held):
            wider = np.empty(max(len(self.held) * 3 // 2, self.n + len(values)), dtype=self.held.dtype)
            wider[: self.n] = self.held[: self.n]
            self.held = wider
        self.held[self.n : self.n + len(values)] = values
        self.n += len(values)

    @property
    def all(self) -> np.ndarray:
        return self.held[: self.n]


_FREE = np.uint64(0)


class _Generation:
    """Pieces and their ids in flat arrays, found by hash and compared byte by byte."""

    def __init__(self, most: int):
        self.most, bits = most, max(4, (2 * most - 1).bit_length())
        self.shift, self.mask = np.uint64(64 - bits), np.uint64((1 << bits) - 1)
        self.keys = np.full(1 << bits, _FREE, dtype=np.uint64)
        self.entry = np.full(1 << bits, -1, dtype=np.int32)
        self.text, self.text_end, self.ids, self.ids_end = _Growing(np.uint8), _Growing(np.int64), _Growing(np.uint32), _Growing(np.int64)
        self.text_end.add(np.zeros(1)), self.ids_end.add(np.zeros(1))

    def __len__(self) -> int:
        return self.text_end.n - 1

    def find(self, hashes: np.ndarray, data: np.ndarray, off: np.ndarray) -> np.ndarray:
        """Entry of each piece, -1 where there is none."""
        slot, out, todo = hashes >> self.shift, np.full(len(hashes), -1, dtype=np.int64), np.arange(len(hashes))
        while len(todo):
            there = self.keys[slot[todo]]
            hit = there == hashes[todo]
            out[todo[hit]] = self.entry[slot[todo[hit]]]
            todo = todo[~hit & (there != _FREE)]
            slot[todo] = slot[todo] + np.uint64(1) & self.mask
        ends, at = self.text_end.all, np.flatnonzero(out >= 0)
        size = off[at + 1] - off[at]
        at = at[ends[out[at] + 1] - ends[out[at]] == size]
        own, sizes = kernel.ragged(off, data, at)
        held, _ = kernel.ragged(ends, self.text.all, out[at])
        sure = np.full(len(hashes), -1, dtype=np.int64)
        if len(at):
            same = np.logical_and.reduceat(own == held, np.cumsum(sizes) - sizes)
            sure[at[same]] = out[at[same]]
        return sure

    def add(self, hashes: np.ndarray, data: np.ndarray, sizes: np.ndarray, ids: np.ndarray, counts: np.ndarray) -> None:
        first = len(self)
        self.text_end.add(np.cumsum(sizes) + self.text.n), self.text.add(data)
        self.ids_end.add(np.cumsum(counts) + self.ids.n), self.ids.add(ids)
        slot, todo = hashes >> self.shift, np.arange(len(hashes))
        while len(todo):
            at = slot[todo]
            free = self.keys[at] == _FREE
            self.entry[at[free]] = first + todo[free]  # of several the last one stays
            won = todo[free & (self.entry[at] == first + todo)]
            self.keys[slot[won]] = hashes[won]
            todo = np.setdiff1d(todo, won, assume_unique=True)
            slot[todo] = slot[todo] + np.uint64(1) & self.mask

    def runs(self, entries: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        return kernel.ragged(self.ids_end.all, self.ids.all, entries)


class Memo:
    """Ids of pieces met lately, in two generations of at most ``most`` pieces.

    When the younger generation is full it becomes the older one, whose pieces
    are forgotten unless they come up again; so pieces in use stay known.  Some
    fifty bytes a piece; pieces longer than ``longest`` bytes are not kept.
    """

    def __init__(self, encode: Callable[[list[str]], tuple[np.ndarray, np.ndarray]], most: int = 600_000, longest: int = 64):
        self.encode, self.most, self.longest = encode, most, longest
        self.clear()

    def clear(self) -> None:
        self.young, self.old = _Generation(self.most), None

    def distinct(self, words: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Ids of distinct pieces end to end, and the number of ids of each."""
        data, off = kernel.utf8(words)
        hashes = kernel.span_hashes(data, off[:-1], off[1:]) | np.uint64(1)
        at = self.young.find(hashes, data, off)
        parts = [(np.flatnonzero(at >= 0), *self.young.runs(at[at >= 0]))]
        missing = np.flatnonzero(at < 0)
        keep = []
        if self.old is not None and len(missing):
            own, sizes = kernel.ragged(off, data, missing)
            before = self.old.find(hashes[missing], own, np.concatenate(([0], np.cumsum(sizes))))
            parts.append((missing[before >= 0], *self.old.runs(before[before >= 0])))
            keep.append(parts[-1])
            missing = missing[before < 0]
        if len(missing):
            parts.append((missing, *self.encode(words.take(pa.array(missing)).to_numpy(zero_copy_only=False).tolist())))
            keep.append(parts[-1])
        for which, ids, counts in keep:
            short = off[which + 1] - off[which] <= self.longest
            for a in range(0, int(short.sum()), self.most):
                some = np.flatnonzero(short)[a : a + self.most]
                if len(self.young) + len(some) > self.most:
                    self.young, self.old = _Generation(self.most), self.young
                own, sizes = kernel.ragged(off, data, which[some])
                ends = np.concatenate(([0], np.cumsum(counts)))
                self.young.add(hashes[which[some]], own, sizes, kernel.ragged(ends, ids, some)[0], counts[some])
        return laid_out(parts, len(words))

    def runs(self, pieces: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all pieces end to end, and the number of ids of each piece."""
        if not len(pieces):
            return np.empty(0, np.uint32), np.empty(0, np.int64)
        coded = pieces.dictionary_encode()
        ids, sizes = self.distinct(coded.dictionary)
        return kernel.ragged(np.concatenate(([0], np.cumsum(sizes))), ids, coded.indices.to_numpy(zero_copy_only=False))


def laid_out(parts: list[tuple[np.ndarray, np.ndarray, np.ndarray]], n: int) -> tuple[np.ndarray, np.ndarray]:
    """Runs given in several parts (their numbers, values and sizes) in the order of their numbers."""
    which, flat, counts = (np.concatenate([p[k] for p in parts]) for k in range(3))
    place = np.empty(n, dtype=np.int64)
    place[which] = np.arange(len(which))
    return kernel.ragged(np.concatenate(([0], np.cumsum(counts))), flat, place)


def encode_rows(column: pa.Array, cut, memo: Memo, added: Iterable[str], whole: Callable[[str], list[int]]) -> list[np.ndarray]:
    """uint32 ids of each row: by pieces, or whole where pieces would not do."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    column = pc.fill_null(column, "")
    odd = irregular(column, added)
    plain = pc.if_else(pa.array(odd), "", column) if odd.any() else column
    pieces, row = cut(*kernel.utf8(plain))
    ids, sizes = memo.runs(pieces)
    ends = row_ends(row, sizes, len(column))
    out = [ids[a:b] for a, b in zip(ends, ends[1:])]
    for k in np.flatnonzero(odd):
        out[k] = np.array(whole(column[int(k)].as_py()), dtype=np.uint32)
    return out


def row_ends(row: np.ndarray, sizes: np.ndarray, rows: int) -> np.ndarray:
    """Where each row's ids start, and the end of the last one's."""
    counts = np.bincount(row, weights=sizes, minlength=rows) if len(row) else np.zeros(rows)
    return np.concatenate(([0], np.cumsum(counts.astype(np.int64))))
