"""Benchmark decontamination by greedy string tiling.

Texts and benchmark items are sequences of words (A-Z lower-cased).  Rolling
Karp-Rabin hashes of ``min_match`` words join the two sides on shared seeds;
for each document and item that share one, consecutive seeds on one diagonal
form maximal matches, which are tiled greedily: the longest match whose words
are unmarked on both sides is marked first, ties by item and then document
position, and what marking leaves of a match stays in the race while it has
``min_match`` words.  An item counts as leaked when tiles cover at least
``coverage`` of its words, in whatever order its parts occur.

Plan: the benchmark side is broadcast in blocks of at most ``block_bytes`` of
text (its size is measured first; one block is the usual case), each block in
one Arrow pass over the documents.  Tilings of different items do not depend
on one another, so blocks are exact, and no document text is shuffled.

Defined cases: null or wordless texts and items match nothing; an item with
fewer words than ``min_match`` is sought as a whole; items with a null id are
left out; repeated items or documents give a row each; a document with a null
doc_id is judged like any other.
"""

from __future__ import annotations

import heapq
import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..cluster import ship
from . import kernel

MIN_MATCH, COVERAGE, BLOCK_BYTES = 5, 0.5, 8 << 20


def _sequences(column: pa.Array) -> tuple[kernel.Words, np.ndarray]:
    data, off = kernel.utf8(column)
    words = kernel.Words(kernel.lower_ascii(data), off)
    return words, words.hashes()


class SeedIndex:
    """Benchmark items as hashed word sequences, found by their seeds.

    Flat arrays: some forty bytes a word, which is what a worker holds of it.
    """

    def __init__(self, ids: list[int], texts: list[str | None], min_match: int):
        words, self.words = _sequences(pa.array(texts, pa.string()))
        self.ids, self.min_match, self.first = ids, min_match, words.first
        size = words.count.astype(np.int64)
        self.size = size
        wanted = np.minimum(size, min_match)
        self.seeds: dict[int, tuple[np.ndarray, np.ndarray, np.ndarray]] = {}
        for n in np.unique(wanted[wanted > 0]).tolist():
            grams, at = words.grams(self.words, n)
            own = wanted[words.row[at]] == n
            grams, at = grams[own], at[own]
            order = np.argsort(grams, kind="stable")
            self.seeds[n] = grams[order], words.row[at][order].astype(np.int32), at[order]
        self.filters = {n: self._filter(grams) for n, (grams, _, _) in self.seeds.items()}

    @staticmethod
    def _filter(seeds: np.ndarray) -> np.ndarray:
        table = np.zeros(1 << max(16, math.ceil(math.log2(16 * len(seeds) + 1))), dtype=bool)
        table[(seeds & np.uint64(len(table) - 1)).astype(np.int64)] = True
        return table

    def _meetings(self, n: int, words: kernel.Words, hashes: np.ndarray) -> np.ndarray:
        """Rows (text row, item, diagonal, word of the item, word of the text) of all equal runs of ``n`` words, in that order."""
        seeds, item, at = self.seeds[n]
        grams, place = words.grams(hashes, n)
        table = self.filters[n]
        near = np.flatnonzero(table[(grams & np.uint64(len(table) - 1)).astype(np.int64)])
        low, high = (np.searchsorted(seeds, grams[near], side=x) for x in ("left", "right"))
        picks, sizes = kernel.spans(np.arange(len(seeds)), low, high)
        place = np.repeat(place[near], sizes)
        sure = np.ones(len(picks), dtype=bool)
        for j in range(n):  # equal hashes of windows are not taken on trust
            sure &= self.words[at[picks] + j] == hashes[place + j]
        picks, place = picks[sure], place[sure]
        row, items = words.row[place], item[picks].astype(np.int64)
        i, j = at[picks] - self.first[items], place - words.first[row]
        order = np.lexsort((i, j - i, items, row))
        return np.stack([row, items, j - i, i, j])[:, order]

    def leaks(self, column: pa.Array) -> Iterator[tuple[int, int, int, int]]:
        """(row, item, tiles, covered words) for each row and item sharing a seed."""
        words, hashes = _sequences(column)
        out = []
        for n in self.seeds:
            row, item, shift, i, j = self._meetings(n, words, hashes)
            if not len(row):
                continue
            starts = np.ones(len(row), dtype=bool)
            starts[1:] = (row[1:] != row[:-1]) | (item[1:] != item[:-1]) | (shift[1:] != shift[:-1]) | (i[1:] != i[:-1] + 1)
            head = np.flatnonzero(starts)
            length = np.diff(np.append(head, len(row))) + n - 1
            row, item, i, j = (x[head] for x in (row, item, i, j))
            new = np.ones(len(row), dtype=bool)
            new[1:] = (row[1:] != row[:-1]) | (item[1:] != item[:-1])
            bounds = [*np.flatnonzero(new).tolist(), len(row)]
            for a, b in zip(bounds, bounds[1:]):
                out.append((int(row[a]), int(item[a]), *tile(length[a:b], i[a:b], j[a:b], int(self.size[item[a]]), n)))
        yield from sorted(out)


def tile(length: np.ndarray, i: np.ndarray, j: np.ndarray, item_words: int, n: int) -> tuple[int, int]:
    """Number of tiles and item words covered, given all maximal matches: their lengths and starts on both sides.

    Tiles take no more words of the text than the item has, and so stand in
    the way of twice as many starts at most.  Of matches of one length and one
    place in the item, those behind the first ``2 * item_words + 1`` are never
    needed: an earlier one is still free.
    """
    order = np.lexsort((j, i, -length))
    length, i, j = length[order], i[order], j[order]
    head = np.ones(len(order), dtype=bool)
    head[1:] = (length[1:] != length[:-1]) | (i[1:] != i[:-1])
    at = np.arange(len(order))
    early = at - np.maximum.accumulate(np.where(head, at, 0)) <= 2 * item_words
    race = list(zip((-length[early]).tolist(), i[early].tolist(), j[early].tolist()))  # sorted, and so a heap
    marked_item, marked_text, tiles = np.zeros(item_words, dtype=bool), set(), 0
    while race:
        size, a, b = heapq.heappop(race)
        free = [k for k in range(-size) if not marked_item[a + k] and b + k not in marked_text]
        if len(free) == -size:
            marked_item[a : a - size] = True
            marked_text.update(range(b, b - size))
            tiles += 1
            continue
        run: list[int] = []
        for k in [*free, None]:
            if run and (k is None or k > run[-1] + 1):
                if len(run) >= n:
                    heapq.heappush(race, (-len(run), a + run[0], b + run[0]))
                run = []
            if k is not None:
                run.append(k)
    return tiles, int(marked_item.sum())


def _blocks(benchmark: DataFrame, min_match: int, block_bytes: int) -> Iterator[SeedIndex]:
    ship(benchmark.sparkSession)
    items = benchmark.select(F.col("item_id").cast("long").alias("item_id"), F.col("text").cast("string").alias("text")).where("item_id is not null and text is not null")
    size = items.agg(F.sum(F.octet_length("text") + 16)).first()[0] or 0
    blocks = 2 * size // block_bytes + 1
    for k in range(blocks):
        part = items if blocks == 1 else items.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(blocks)) == k)
        rows = part.orderBy("item_id", "text").collect()
        yield SeedIndex([r.item_id for r in rows], [r.text for r in rows], min_match)


_PAIR = "doc_id long, item_id long, n_tiles long, covered_words long, item_words long, coverage double"


def _finder(index, coverage: float):
    def run(batches):
        known = index.value
        for part in kernel.slices(batches):
            rows = [(r, known.ids[i], t, c, int(known.size[i])) for r, i, t, c in known.leaks(part.column("text")) if c >= coverage * int(known.size[i])]
            picks = pa.array([x[0] for x in rows], pa.int64())
            columns = [pa.array([x[k] for x in rows], pa.int64()) for k in range(1, 5)]
            yield pa.RecordBatch.from_arrays(
                [part.column("doc_id").cast(pa.int64()).take(picks), *columns, pa.array([x[3] / x[4] for x in rows], pa.float64())],
                names=[x.split()[0] for x in _PAIR.split(", ")],
            )

    return run


def _cleaner(index, coverage: float):
    def run(batches):
        known = index.value
        for part in kernel.slices(batches):
            leaked = {r for r, i, _, c in known.leaks(part.column("text")) if c >= coverage * int(known.size[i])}
            yield part.filter(pa.array([r not in leaked for r in range(part.num_rows)], pa.bool_()))

    return run


def leaked_items(docs: DataFrame, benchmark: DataFrame, min_match: int = MIN_MATCH, coverage: float = COVERAGE, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """One row per document and benchmark item that it leaks."""
    context = docs.sparkSession.sparkContext
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    out = None
    for block in _blocks(benchmark, min_match, block_bytes):
        part = texts.mapInArrow(_finder(context.broadcast(block), coverage), _PAIR)
        out = part if out is None else out.union(part)
    return out


def without_leaks(docs: DataFrame, benchmark: DataFrame, min_match: int = MIN_MATCH, coverage: float = COVERAGE, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """The rows of ``docs``, all columns as they are, that leak no item."""
    context = docs.sparkSession.sparkContext
    for block in _blocks(benchmark, min_match, block_bytes):
        docs = docs.mapInArrow(_cleaner(context.broadcast(block), coverage), docs.schema)
    return docs
