"""A minimal acyclic transducer from words to runs of token ids.

Words are added in byte order; as soon as a branch can no longer change, its
states are looked up in a register of equal states, so common suffixes are
shared while the automaton grows.  Outputs do not stand in the way of sharing:
every edge carries how many words precede it among its state's words, so the
sum along a word's path is the word's number, and the number indexes its ids.

The result is a set of flat arrays in one file that readers memory-map.
Lookups run over many words at once, one byte position at a time.
"""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np

from . import kernel

_PARTS = ["edge_key", "edge_to", "edge_skip", "final", "run_end", "run_ids"]
_TYPES = ["<u8", "<u4", "<u4", "<u1", "<u4", "<u4"]


def _states(words: Sequence[bytes]) -> tuple[list[tuple], int]:
    """Registered states, each (is final, ((byte, state), ...)); the root's number."""
    register: dict[tuple, int] = {}
    states: list[tuple] = []

    def settle(node: list) -> int:
        key = (node[0], tuple(node[1]))
        if key not in register:
            register[key] = len(states)
            states.append(key)
        return register[key]

    path: list[list] = [[False, []]]  # open states of the last word; the edge to the next one is appended when it settles
    labels: list[int] = []
    last = b""
    for word in words:
        common = 0
        while common < min(len(last), len(word)) and last[common] == word[common]:
            common += 1
        while len(labels) > common:
            done = settle(path.pop())
            path[-1][1].append((labels.pop(), done))
        for byte in word[common:]:
            labels.append(byte)
            path.append([False, []])
        path[-1][0] = True
        last = word
    while labels:
        done = settle(path.pop())
        path[-1][1].append((labels.pop(), done))
    return states, settle(path[0])


def compile_words(entries: dict[bytes, Sequence[int]]) -> bytes:
    """The file's bytes for ``entries``: word to ids."""
    words = sorted(entries)
    states, root = _states(words)
    below = np.zeros(len(states), dtype=np.int64)
    keys, to, skip = [], [], []
    for k, (final, edges) in enumerate(states):  # a state's targets come before it
        count = int(final)
        for byte, target in edges:
            keys.append(k << 8 | byte), to.append(target), skip.append(count)
            count += int(below[target])
        below[k] = count
    runs = [np.asarray(entries[w], dtype="<u4") for w in words]
    arrays = [
        keys, to, skip, [x[0] for x in states],
        np.cumsum([0, *map(len, runs)]), np.concatenate(runs) if runs else [],
    ]
    arrays = [np.asarray(a, dtype=t) for a, t in zip(arrays, _TYPES)]
    head = np.array([root, len(words), *map(len, arrays)], dtype="<u8")
    out, at = [head.tobytes()], head.nbytes
    for a in arrays:
        out.append(b"\0" * (-at % 8))
        out.append(a.tobytes())
        at += -at % 8 + a.nbytes
    return b"".join(out)


class Lexicon:
    """Read-only view of a compiled file, memory-mapped or in memory."""

    def __init__(self, buffer):
        head = np.frombuffer(buffer, "<u8", 2 + len(_PARTS))
        self.root, self.words = int(head[0]), int(head[1])
        at = head.nbytes
        for name, kind, size in zip(_PARTS, _TYPES, head[2:].tolist()):
            at += -at % 8
            part = np.frombuffer(buffer, kind, size, at)
            at += part.nbytes
            setattr(self, name, part)

    def find(self, data: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        """Number of the word at each span of ``data``, -1 where it is not in the lexicon."""
        size = end - start
        number = np.zeros(len(size), dtype=np.int64)
        state = np.full(len(size), self.root, dtype=np.uint64)
        alive = np.arange(len(size)) if len(self.edge_key) else np.empty(0, np.int64)
        out = np.full(len(size), -1, dtype=np.int64)
        if not len(self.final):
            return out
        at = 0
        while len(alive):
            over = alive[size[alive] == at]
            hit = over[self.final[state[over]].astype(bool)]
            out[hit] = number[hit]
            alive = alive[size[alive] > at]
            if not len(alive):
                break
            key = state[alive] << np.uint64(8) | data[start[alive] + at]
            edge = np.minimum(np.searchsorted(self.edge_key, key), len(self.edge_key) - 1)
            found = self.edge_key[edge] == key
            alive, edge = alive[found], edge[found]
            number[alive] += self.edge_skip[edge]
            state[alive] = self.edge_to[edge]
            at += 1
        return out

    def ids(self, numbers: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Ids of the words of these numbers, end to end, and the number of each."""
        return kernel.ragged(self.run_end.astype(np.int64), self.run_ids.astype(np.int64), numbers)
