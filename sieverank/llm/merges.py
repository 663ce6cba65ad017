"""Byte-pair merges of many words at once.

All words lie end to end in one array of symbols.  A step finds, for every
word, its pair of lowest rank (the leftmost of equals), merges it, and looks up
the two pairs that this changes; words without a known pair leave.  So each
word goes through exactly the merges that it would go through alone, while the
work of a step is a handful of array operations over all words.
"""

from __future__ import annotations

import numpy as np

from . import kernel

#: Rank of a pair that no merge joins.
NEVER = np.int32(2**31 - 1)
_EMPTY = np.uint64(2**64 - 1)
_SPREAD = np.uint64(0x9E3779B97F4A7C15)


class PairTable:
    """Ranks of symbol pairs in an open-addressing table."""

    def __init__(self, left: np.ndarray, right: np.ndarray, rank: np.ndarray):
        bits = max(4, int(np.ceil(np.log2(4 * len(left) + 1))))
        self.shift, self.mask = np.uint64(64 - bits), np.uint64((1 << bits) - 1)
        self.keys = np.full(1 << bits, _EMPTY, dtype=np.uint64)
        self.ranks = np.full(1 << bits, NEVER, dtype=np.int32)
        key = self._key(left, right)
        slot, todo = self._slot(key), np.arange(len(key))
        while len(todo):
            at = slot[todo]
            free = self.keys[at] == _EMPTY
            owner = np.full(1 << bits, -1, dtype=np.int64)
            owner[at[free]] = todo[free]
            won = todo[free & (owner[at] == todo)]
            self.keys[slot[won]], self.ranks[slot[won]] = key[won], rank[won]
            todo = np.setdiff1d(todo, won, assume_unique=True)
            slot[todo] = (slot[todo] + np.uint64(1)) & self.mask

    @staticmethod
    def _key(left: np.ndarray, right: np.ndarray) -> np.ndarray:
        return left.astype(np.uint64) << np.uint64(32) | right.astype(np.uint64)

    def _slot(self, key: np.ndarray) -> np.ndarray:
        return key * _SPREAD >> self.shift

    def find(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        key = self._key(left, right)
        slot = self._slot(key)
        there = self.keys[slot]
        out = np.where(there == key, self.ranks[slot], NEVER)
        todo = np.flatnonzero((there != key) & (there != _EMPTY))
        while len(todo):
            slot[todo] = (slot[todo] + np.uint64(1)) & self.mask
            there = self.keys[slot[todo]]
            hit = there == key[todo]
            out[todo[hit]] = self.ranks[slot[todo[hit]]]
            todo = todo[~hit & (there != _EMPTY)]
        return out


def merge_all(symbols: np.ndarray, size: np.ndarray, table: PairTable, joined: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Symbols of all words after their merges, end to end, and each word's number of them.

    ``size``: symbols of each word, one at least; ``joined``: the symbol that a merge of each rank gives.
    """
    symbols, size = symbols.astype(np.int64), size.astype(np.int64)
    out_size, words, done = np.zeros(len(size), dtype=np.int64), np.arange(len(size)), []
    ranks = np.full(len(symbols), NEVER, dtype=np.int32)
    ends = np.cumsum(size)
    inner = np.ones(len(symbols), dtype=bool)
    inner[ends - 1] = False
    at = np.flatnonzero(inner)
    ranks[at] = table.find(symbols[at], symbols[at + 1])
    while len(size):
        start = np.cumsum(size) - size
        least = np.minimum.reduceat(ranks, start)
        open_ = least != NEVER
        if not open_.all():
            stay = np.repeat(open_, size)
            done.append((words[~open_], symbols[~stay]))
            out_size[words[~open_]] = size[~open_]
            symbols, ranks = symbols[stay], ranks[stay]
            words, size, least = words[open_], size[open_], least[open_]
            if not len(size):
                break
            start = np.cumsum(size) - size
        hits = np.flatnonzero(ranks == np.repeat(least, size))
        owner = np.searchsorted(start, hits, side="right")
        first = np.ones(len(hits), dtype=bool)
        first[1:] = owner[1:] != owner[:-1]
        at = hits[first]
        symbols[at] = joined[least]
        ranks[at] = NEVER
        more = at[at + 2 < start + size]
        ranks[more] = table.find(symbols[more], symbols[more + 2])
        back = at[at > start]
        ranks[back - 1] = table.find(symbols[back - 1], symbols[back])
        keep = np.ones(len(symbols), dtype=bool)
        keep[at + 1] = False
        symbols, ranks, size = symbols[keep], ranks[keep], size - 1
    order = np.concatenate([w for w, _ in done]) if done else np.empty(0, np.int64)
    flat = np.concatenate([s for _, s in done]) if done else np.empty(0, np.int64)
    ends = np.concatenate(([0], np.cumsum(out_size[order])))
    place = np.empty(len(order), dtype=np.int64)
    place[order] = np.arange(len(order))
    return kernel.ragged(ends, flat, place)[0], out_size
