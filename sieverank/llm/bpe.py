"""Byte-pair encoding with a transducer lexicon for frequent words.

For tokenizer files of one kind: text normalised to NFC, white space and case
folded, words cut by a pattern that drops white space, bytes spelled as
printable characters, an end-of-word mark on each word's last symbol, and
merges by rank.  Words are encoded in two ways that give equal ids: frequent
ones are read from a minimal acyclic transducer compiled once and memory-mapped
by each worker; all others are merged exactly, lowest rank first, leftmost
among equals, many words at a time.  A slice of texts is cut at white space,
each distinct piece of it is encoded once, and nothing is remembered beyond
the slice, so that a worker's memory does not grow with what it has seen.

Which words are frequent is counted over all documents: every task counts its
white-space pieces slice by slice, a sum merges the counts, and a histogram
over powers of two (a few dozen rows on the driver) finds the least count that
leaves at most ``lexicon_words`` pieces.  The lexicon is bounded by that
parameter and broadcast; it changes speed only, never ids.

Decoding looks tokens up by id and joins them with single spaces, as the
library does for files that name no decoder.

Defined cases: a null text is empty and gives no ids; pieces with white space
outside ASCII or with the text of an added token are encoded by the library
itself; repeated rows are encoded each; a null doc_id is kept.
"""

from __future__ import annotations

import functools
import hashlib
import heapq
import itertools
import json
import mmap
import os
import tempfile
import unicodedata

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..cluster import ship
from . import kernel, pieces
from .library import description
from .merges import PairTable, merge_all
from .transducer import Lexicon, compile_words

#: The pattern that cuts words, and the clipped forms that it takes after an apostrophe.
_PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"
_CLIPPED = ("s", "t", "re", "ve", "m", "ll", "d")
_SPACE, _LETTER, _DIGIT, _OTHER = range(4)

#: Bytes of text that are cut and encoded at once.
_SLICE_BYTES = 2 << 20

#: Symbols of the longest word that is merged together with others.
_LONG = 64


@functools.cache
def _kinds() -> np.ndarray:
    """What the pattern takes each code point for."""
    out = np.full(0x110000, _OTHER, dtype=np.uint8)
    every = "".join(map(chr, itertools.chain(range(0xD800), range(0xE000, 0x110000))))
    for kind, found in ((_LETTER, r"\p{L}+"), (_DIGIT, r"\p{N}+"), (_SPACE, r"\s+")):
        for run in regex.finditer(found, every):
            a, b = ord(every[run.start()]), ord(every[run.end() - 1])
            out[a : b + 1] = kind
    return out


def _spelling() -> list[str]:
    """The printable character that stands for each byte."""
    plain = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    rest = itertools.count(0x100)
    return [chr(b) if b in plain else chr(next(rest)) for b in range(256)]


class Merger:
    """Exact encoding of single words, and the tables for decoding."""

    def __init__(self, text: str):
        parsed = json.loads(text)
        model = parsed["model"]
        self.text, self.vocab, self.mark = text, model["vocab"], model["end_of_word_suffix"] or ""
        self.added = {x["content"]: x["id"] for x in parsed["added_tokens"]}
        rank = (x if isinstance(x, list) else x.split(" ", 1) for x in model["merges"])
        self.pairs = {}
        for k, (a, b) in enumerate(rank):
            self.pairs.setdefault((self.vocab[a], self.vocab[b]), (k, self.vocab[a + b]))
        steps = parsed["pre_tokenizer"]["pretokenizers"]
        if next(s["pattern"]["Regex"] for s in steps if s["type"] == "Split") != _PATTERN:
            raise ValueError("this tokenizer cuts words by another pattern")
        spelled = _spelling()
        self.inner = np.array([self.vocab[c] for c in spelled], dtype=np.int64)
        self.outer = np.array([self.vocab[c + self.mark] for c in spelled], dtype=np.int64)
        found = np.array([(a, b, r, x) for (a, b), (r, x) in self.pairs.items()], dtype=np.int64).reshape(-1, 4)
        self.table = PairTable(found[:, 0], found[:, 1], found[:, 2].astype(np.int32))
        self.joined = np.zeros(int(found[:, 2].max(initial=0)) + 1, dtype=np.int64)
        self.joined[found[:, 2]] = found[:, 3]
        names = {**{v: k for k, v in self.vocab.items()}, **{v: k for k, v in self.added.items()}}
        self.names = pa.array([names.get(k, "") for k in range(max(names) + 1)])
        self._library = None
        kernel.give_back()  # the parsed file is larger than what is kept of it

    def words(self, cut: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """Folded bytes of the pieces, starts and ends of their words in them, and each word's piece."""
        text = pc.binary_join(pa.ListArray.from_arrays([0, len(cut)], cut), "\n")[0].as_py()
        if not text.isascii():
            text = unicodedata.normalize("NFC", text)
        # a capital sigma is the one letter whose small form depends on its neighbours
        text = "".join(map(str.lower, text)) if "\u03a3" in text else text.lower()
        points = np.frombuffer(text.encode("utf-32-le"), np.uint32)
        data = np.frombuffer(text.encode(), np.uint8)
        kinds = _kinds()[points]
        first = kinds != _SPACE
        first[1:] &= (kinds[1:] != kinds[:-1]) | (kinds[1:] == _DIGIT)
        for k in np.flatnonzero((points == 0x27) & first).tolist():
            size = next((len(x) for x in _CLIPPED if text.startswith(x, k + 1)), 0)
            if size:
                first[k + 1 : k + 1 + size] = False
                if k + 1 + size < len(first) and kinds[k + 1 + size] == _LETTER:
                    first[k + 1 + size] = True
        start = np.flatnonzero(first)
        if not len(start):
            return data, start, start, start
        inside = kinds != _SPACE
        # a word ends where the next one starts or white space does
        ends = np.flatnonzero(np.append(inside & ~np.append(inside[1:] & ~first[1:], False), False))
        piece = np.cumsum(points == 0x0A)[start]
        width = 1 + (points > 0x7F).astype(np.int64) + (points > 0x7FF) + (points > 0xFFFF)
        upto = np.concatenate(([0], np.cumsum(width)))
        return data, upto[start], upto[ends + 1], piece

    def merge(self, data: np.ndarray, start: np.ndarray, end: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Ids of the words at these bytes, end to end, and the number of each."""
        flat, size = kernel.spans(data, start, end)
        symbols = self.inner[flat]
        last = np.cumsum(size) - 1
        symbols[last] = self.outer[flat[last]]
        long = size > _LONG
        if not long.any():
            return merge_all(symbols, size, self.table, self.joined)
        ends = np.concatenate(([0], last + 1))
        some, rest = np.flatnonzero(~long), np.flatnonzero(long)
        ids, counts = merge_all(*kernel.ragged(ends, symbols, some), self.table, self.joined)
        alone = [self._merge_long(symbols[ends[k] : ends[k + 1]].tolist()) for k in rest]
        own = np.array([i for x in alone for i in x], dtype=np.int64)
        return pieces.laid_out([(some, ids, counts), (rest, own, np.array(list(map(len, alone)), dtype=np.int64))], len(size))

    def _merge_long(self, parts: list[int]) -> list[int]:
        """The same for one long word, by a heap over a linked list."""
        n, pairs = len(parts), self.pairs
        left, right = list(range(-1, n - 1)), list(range(1, n + 1))
        queue = [(pairs[p][0], k, p) for k, p in enumerate(zip(parts, parts[1:])) if p in pairs]
        heapq.heapify(queue)
        gone = bytearray(n + 1)
        while queue:
            _, k, pair = heapq.heappop(queue)
            j = right[k]
            if gone[k] or j >= n or (parts[k], parts[j]) != pair:
                continue
            parts[k], gone[j], right[k] = pairs[pair][1], 1, right[j]
            if right[k] < n:
                left[right[k]] = k
            for a, b in ((left[k], k), (k, right[k])):
                if a >= 0 and b < n and (parts[a], parts[b]) in pairs:
                    heapq.heappush(queue, (pairs[parts[a], parts[b]][0], a, (parts[a], parts[b])))
        return [parts[k] for k in range(n) if not gone[k]]

    def by_library(self, text: str) -> list[int]:
        if self._library is None:
            os.environ["TOKENIZERS_PARALLELISM"] = "false"
            from tokenizers import Tokenizer

            self._library = Tokenizer.from_str(self.text)
            self._library.no_truncation()
            self._library.no_padding()
        return self._library.encode(text, add_special_tokens=False).ids

    def decode(self, ids: np.ndarray, sizes: np.ndarray) -> pa.Array:
        """Texts of runs of ids: their tokens with single spaces between."""
        ends = pa.array(np.concatenate(([0], np.cumsum(sizes))), pa.int32())
        return pc.binary_join(pa.ListArray.from_arrays(ends, self.names.take(pa.array(ids.astype(np.int64)))), " ")


class Encoder:
    """A merger with a memory-mapped lexicon in front."""

    def __init__(self, text: str, lexicon: bytes):
        self.merger = Merger(text)
        with tempfile.TemporaryFile() as f:  # unlinked at once: the map alone keeps it
            f.write(lexicon)
            f.flush()
            self.lexicon = Lexicon(mmap.mmap(f.fileno(), 0, access=mmap.ACCESS_READ))

    def distinct(self, cut: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Ids of pieces end to end, and the number of ids of each."""
        known = self.merger
        odd = pieces.irregular(cut, known.added)
        data, start, end, piece = known.words(pc.if_else(pa.array(odd), "", cut) if odd.any() else cut)
        number = self.lexicon.find(data, start, end)
        hit, miss = np.flatnonzero(number >= 0), np.flatnonzero(number < 0)
        parts = [(hit, *self.lexicon.ids(number[hit]))]
        if len(miss):
            parts.append((miss, *known.merge(data, start[miss], end[miss])))
        ids, counts = pieces.laid_out(parts, len(number))
        sizes = np.bincount(piece, weights=counts, minlength=len(cut)).astype(np.int64) if len(piece) else np.zeros(len(cut), dtype=np.int64)
        if not odd.any():
            return ids, sizes
        plain, rest = np.flatnonzero(~odd), np.flatnonzero(odd)
        alone = [known.by_library(cut[int(k)].as_py()) for k in rest]
        own = np.array([i for x in alone for i in x], dtype=np.int64)
        return pieces.laid_out([(plain, ids, sizes[plain]), (rest, own, np.array(list(map(len, alone)), dtype=np.int64))], len(cut))

    def encode(self, column) -> tuple[np.ndarray, np.ndarray, pa.Array]:
        """Ids of all rows end to end, where each row's start, and the rows decoded again."""
        cut, row = pieces.bare_pieces(*kernel.utf8(column))
        coded = cut.dictionary_encode()
        picks = coded.indices.to_numpy(zero_copy_only=False).astype(np.int64)
        ids, sizes = self.distinct(coded.dictionary)
        spoken = self.merger.decode(ids, sizes)
        flat, counts = kernel.ragged(np.concatenate(([0], np.cumsum(sizes))), ids, picks)
        heard = counts > 0  # a piece of other white space alone has no ids, and no place between two spaces
        ends = np.concatenate(([0], np.cumsum(np.bincount(row[heard], minlength=len(column)))))
        decoded = pc.binary_join(pa.ListArray.from_arrays(pa.array(ends, pa.int32()), spoken.take(pa.array(picks[heard]))), " ")
        return flat, pieces.row_ends(row, counts, len(column)), decoded


_built: dict[tuple, Encoder] = {}


def encoder(tokenizer, lexicon) -> Encoder:
    """One per worker process, kept over tasks."""
    key = (hash(tokenizer.value), hash(lexicon.value))
    if key not in _built:
        _built.clear()
        _built[key] = Encoder(tokenizer.value, lexicon.value)
    return _built[key]


def _count(batches):
    for part in kernel.slices(batches, limit=_SLICE_BYTES):
        cut, _ = pieces.bare_pieces(*kernel.utf8(part.column("text")))
        found = pc.value_counts(cut)
        yield pa.RecordBatch.from_arrays([found.field("values"), found.field("counts")], names=["piece", "n"])


def frequent_words(texts: DataFrame, merger: Merger, lexicon_words: int) -> dict[bytes, list[int]]:
    """Ids of the words of at most ``lexicon_words`` most frequent pieces."""
    counts = texts.mapInArrow(_count, "piece string, n long").groupBy("piece").agg(F.sum("n").alias("n")).where("n > 1")
    binned = counts.where(F.length("piece") <= 64).withColumn("bin", F.floor(F.log2("n") * 8).cast("int")).persist()
    try:
        least, total = None, 0
        for r in sorted(binned.groupBy("bin").count().collect(), key=lambda r: -r["bin"]):
            total += r["count"]
            if total > lexicon_words:
                break
            least = r["bin"]
        chosen = [] if least is None else [r.piece for r in binned.where(F.col("bin") >= least).select("piece").collect()]
    finally:
        binned.unpersist()
    held = pa.array(chosen, pa.string())
    data, start, end, _ = merger.words(held.filter(pa.array(~pieces.irregular(held, merger.added))))
    ids, sizes = merger.merge(data, start, end) if len(start) else (np.empty(0, np.int64), np.empty(0, np.int64))
    raw, runs = data.tobytes(), np.split(ids, np.cumsum(sizes)[:-1])
    return {raw[a:b]: run for a, b, run in zip(start.tolist(), end.tolist(), runs)}


def _sha256(texts: pa.Array) -> list[str]:
    data, off = kernel.utf8(texts)
    held = memoryview(np.ascontiguousarray(data))
    return [hashlib.sha256(held[a:b]).hexdigest() for a, b in zip(off[:-1].tolist(), off[1:].tolist())]


def _coder(tokenizer, lexicon, with_ids: bool):
    def run(batches):
        known = encoder(tokenizer, lexicon)
        for part in kernel.slices(batches, limit=_SLICE_BYTES):
            ids, ends, decoded = known.encode(part.column("text"))
            stored = memoryview(ids.astype("<u4").view(np.uint8))
            columns = {
                "doc_id": part.column("doc_id"), "n_tokens": pa.array(np.diff(ends), pa.int64()),
                "ids_sha256": pa.array([hashlib.sha256(stored[4 * a : 4 * b]).hexdigest() for a, b in zip(ends[:-1].tolist(), ends[1:].tolist())], pa.string()),
                "decoded_sha256": pa.array(_sha256(decoded), pa.string()),
            }
            if with_ids:
                columns["ids"] = pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(ids.astype(np.int32)))
            yield pa.RecordBatch.from_arrays(list(columns.values()), names=list(columns))

    return run


def _prepared(docs: DataFrame, tokenizer_path: str, lexicon_words: int):
    spark = docs.sparkSession
    ship(spark)
    text = description(tokenizer_path)
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    compiled = compile_words(frequent_words(texts, Merger(text), lexicon_words))
    return texts, spark.sparkContext.broadcast(text), spark.sparkContext.broadcast(compiled)


_DIGESTS = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string"


def encoded_digests(docs: DataFrame, tokenizer_path: str, lexicon_words: int = 60_000) -> DataFrame:
    """(doc_id, n_tokens, ids_sha256, decoded_sha256) of each document."""
    texts, tokenizer, lexicon = _prepared(docs, tokenizer_path, lexicon_words)
    return texts.mapInArrow(_coder(tokenizer, lexicon, False), _DIGESTS)


def encoded(docs: DataFrame, tokenizer_path: str, lexicon_words: int = 60_000) -> DataFrame:
    """The same with the ids themselves."""
    texts, tokenizer, lexicon = _prepared(docs, tokenizer_path, lexicon_words)
    return texts.mapInArrow(_coder(tokenizer, lexicon, True), f"{_DIGESTS}, ids array<int>")
