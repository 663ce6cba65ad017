"""Quality rules and a hashed n-gram log-likelihood ratio.

Rules on each whole text give the base verdict.  Documents that pass it are
scored by ``sum(log p_target(g) - log p_raw(g)) / n`` over their n hashed word
unigrams and bigrams, where the raw multinomial counts every document of the
corpus and the target multinomial the trusted ones, both with one added to
each bucket.  Every second trusted document (by hashed id) is held out of the
target counts, and the threshold is set below a low quantile of the scores of
those held-out ones that pass the base rules, so the verdict on a document depends on data alone, not on chance,
and documents that the target counts never saw are judged by others like them.

Plan: one Arrow pass measures the number of distinct grams (a probabilistic
counter of a fixed size, merged by maximum), from which ``buckets`` follows.  A
second one counts buckets inside each task and emits packed runs, dealt by
group of neighbouring buckets; each group is merged by one task, which writes
its weights as a file of shared storage.  Workers copy these files once to an
unlinked file of their own and map it, so weights pass neither through the
driver nor a broadcast; a worker needs four bytes of local disk a bucket.  A
third pass scores only held-out documents to place the threshold; the last one
judges every row.  No text is shuffled.

Buckets: the least power of two with ``load`` distinct grams a bucket at most.
With about one gram a bucket the added ones outweigh the target counts and more
junk passes; with hundreds, good and junk grams share buckets.

The trusted documents, all that are labelled good, are a file of sorted hashed
ids in shared storage, mapped in the same way.  The driver holds one partition
of it at a time and the counter's registers.

Defined cases: a null or wordless text has no words, fails the base rules and
is not kept; without trusted documents every document that passes the base
rules is kept; a document labelled both ways counts as not trusted; repeated
rows are judged each by itself; a null doc_id is judged like any other.
"""

from __future__ import annotations

import math
import tempfile
import zlib
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..cluster import ship
from . import kernel
from .files import committed, stream
from .store import fresh_path

_SYMBOLS = np.zeros(256, dtype=bool)
_SYMBOLS[list(b"#*$%&|<>")] = True


@dataclass(frozen=True)
class Rules:
    min_words: int = 20
    window: int = 8
    max_repeat_percent: int = 30
    #: None: derived from the corpus.
    buckets: int | None = None
    load: int = 16
    #: Share of the held-out trusted documents to start from, and how far below
    #: the threshold lies, as a share of the distance to their median.
    quantile: float = 0.001
    margin: float = 0.1


#: Registers of the counter of distinct grams; groups of neighbouring buckets;
#: most entries of a packed run; entries that a task holds before it emits them.
REGISTER_BITS, GROUPS, RUN, HELD = 12, 256, 1024, 1 << 20


def _grams(words: kernel.Words, hashes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all unigrams and bigrams, and the row of each."""
    pairs, at = words.grams(hashes, 2)
    return np.concatenate([hashes, kernel.salted(pairs, 2)]), np.concatenate([words.row, words.row[at]])


def _buckets(words: kernel.Words, hashes: np.ndarray, buckets: int) -> tuple[np.ndarray, np.ndarray]:
    grams, row = _grams(words, hashes)
    return (grams % np.uint64(buckets)).astype(np.int64), row


def _width(buckets: int) -> int:
    """Buckets in a group."""
    return -(-buckets // GROUPS)


@dataclass(frozen=True)
class Weights:
    """Log ratios of counts, a file of shared storage per group that has any, and what normalises them."""

    folder: str
    groups: tuple[int, ...]
    buckets: int
    shift: float

    def mapped(self) -> np.ndarray:
        width = _width(self.buckets)
        return _mapped(self.folder, np.dtype("<f4"), self.buckets, [(f"{self.folder}/{g}", g * width) for g in self.groups])

    def scores(self, words: kernel.Words, hashes: np.ndarray) -> np.ndarray:
        bucket, row = _buckets(words, hashes, self.buckets)
        total = np.bincount(row, weights=self.mapped()[bucket], minlength=words.rows)
        n = np.bincount(row, minlength=words.rows)
        return np.where(n > 0, total / np.maximum(1, n) + self.shift, 0.0)


_maps: dict[str, np.ndarray] = {}


def _mapped(key: str, kind: np.dtype, length: int, parts: list[tuple[str, int]]) -> np.ndarray:
    """Array of files of shared storage, each at its place, mapped from a local copy that has no name."""
    if key not in _maps:
        while len(_maps) > 1:
            del _maps[next(iter(_maps))]
        with tempfile.TemporaryFile() as local:
            local.truncate(max(1, length) * kind.itemsize)
            for uri, at in parts:
                local.seek(at * kind.itemsize)
                with stream(uri) as source:
                    while block := source.read(1 << 20):
                        local.write(block)
            local.flush()
            _maps[key] = np.memmap(local, kind, "r", shape=(max(1, length),))[:length]
    return _maps[key]


def _repeated_words(words: kernel.Words, hashes: np.ndarray, window: int) -> np.ndarray:
    """Per row, words inside windows that occur at least twice in the row."""
    grams, at = words.grams(hashes, window)
    bounds = np.searchsorted(at, words.first)
    out = np.zeros(words.rows, dtype=np.int64)
    for row in range(words.rows):
        lo, hi = bounds[row], bounds[row + 1]
        if hi - lo < 2:
            continue
        own = grams[lo:hi]
        ordered = np.sort(own)
        twice = ordered[1:][ordered[1:] == ordered[:-1]]
        if len(twice):
            again = np.flatnonzero(np.isin(own, twice))
            edge = np.zeros(int(words.count[row]) + 1, dtype=np.int64)
            np.add.at(edge, again, 1)
            np.add.at(edge, again + window, -1)
            out[row] = np.count_nonzero(np.cumsum(edge))
    return out


def _repeated_lines(data: np.ndarray, off: np.ndarray) -> np.ndarray:
    out = np.zeros(len(off) - 1, dtype=np.int64)
    raw = data.tobytes()
    for row in range(len(out)):
        lines = raw[off[row] : off[row + 1]].split(b"\n")
        if len(lines) > 1 and len(seen := set(lines)) < len(lines):
            blank = sum(not x.strip(b" \t\n\v\f\r") for x in lines)
            out[row] = len(lines) - blank - sum(bool(x.strip(b" \t\n\v\f\r")) for x in seen)
    return out


def measures(data: np.ndarray, off: np.ndarray, window: int) -> tuple[dict[str, np.ndarray], kernel.Words, np.ndarray]:
    """The base counts of each row of a slice."""
    words = kernel.Words(data, off)
    hashes = words.hashes()
    points = np.concatenate(([0], np.cumsum(((data & 0xC0) != 0x80) & ~kernel.IS_SPACE[data])))
    symbols = np.concatenate(([0], np.cumsum(_SYMBOLS[data])))
    found = {
        "n_words": words.count.astype(np.int64),
        "word_chars": points[off[1:]] - points[off[:-1]],
        "n_symbols": symbols[off[1:]] - symbols[off[:-1]],
        "n_dup_lines": _repeated_lines(data, off),
        "n_repeat_words": _repeated_words(words, hashes, window),
    }
    return found, words, hashes


def _registers(batches):
    """Per register the longest run of leading zeros, plus one, among the grams dealt to it."""
    most = np.zeros(1 << REGISTER_BITS, dtype=np.int64)
    for part in kernel.slices(batches):
        words = kernel.Words(*kernel.utf8(part.column("text")))
        grams, _ = _grams(words, words.hashes())
        bits = 64 - REGISTER_BITS
        rest = (grams & np.uint64((1 << 52) - 1)).astype(np.float64)
        np.maximum.at(most, (grams >> np.uint64(bits)).astype(np.int64), bits + 1 - np.frexp(rest)[1])
    at = np.flatnonzero(most)
    yield pa.RecordBatch.from_arrays([pa.array(at), pa.array(most[at])], names=["register", "rank"])


def distinct_grams(texts: DataFrame) -> float:
    """About how many different unigrams and bigrams ``texts`` has (within some two percent)."""
    found = texts.mapInArrow(_registers, "register long, rank long").groupBy("register").agg(F.max("rank").alias("rank")).toPandas()
    m, used = 1 << REGISTER_BITS, len(found)
    estimate = 0.7213 / (1 + 1.079 / m) * m * m / (m - used + float(np.exp2(-found["rank"].to_numpy(dtype=np.float64)).sum()))
    return m * math.log(m / (m - used)) if estimate < 2.5 * m and used < m else estimate


def _summed(entries: list[np.ndarray]) -> np.ndarray:
    """Columns (bucket, raw, target), one for each bucket, in order."""
    table = np.concatenate(entries, axis=1)
    table = table[:, np.argsort(table[0], kind="stable")]
    first = np.flatnonzero(np.diff(table[0], prepend=-1))
    return np.vstack([table[:1, first], np.add.reduceat(table[1:], first, axis=1)]) if len(first) else table


def _packed(table: np.ndarray, buckets: int) -> pa.RecordBatch:
    width = _width(buckets)
    cuts = np.searchsorted(table[0], np.arange(GROUPS + 1) * width)
    groups, runs = [], []
    for group, (lo, hi) in enumerate(zip(cuts[:-1], cuts[1:])):
        for at in range(lo, hi, RUN):
            run = table[:, at : min(hi, at + RUN)].copy()
            run[0] = np.diff(run[0] - group * width, prepend=0)
            groups.append(group)
            planes = run.astype("<u4").view(np.uint8).reshape(3, -1, 4).transpose(0, 2, 1)
            runs.append(zlib.compress(planes.tobytes(), 1))
    return pa.RecordBatch.from_arrays([pa.array(groups, pa.int64()), pa.array(runs, pa.binary())], names=["group", "run"])


def _unpacked(run: bytes) -> np.ndarray:
    planes = np.frombuffer(zlib.decompress(run), np.uint8).reshape(3, 4, -1).transpose(0, 2, 1)
    table = np.ascontiguousarray(planes).view("<u4")[:, :, 0].astype(np.int64)
    table[0] = np.cumsum(table[0])
    return table


def _counter(trusted: Trusted, buckets: int):
    def run(batches):
        entries, held = [], 0
        for part in kernel.slices(batches):
            words = kernel.Words(*kernel.utf8(part.column("text")))
            bucket, row = _buckets(words, words.hashes(), buckets)
            if not len(bucket):
                continue
            good = trusted.among(part.column("hashed"), 0)[row].astype(np.int64)
            entries.append(_summed([np.stack([bucket, np.ones_like(bucket), good])]))
            held += entries[-1].shape[1]
            if held > HELD:
                entries = [_summed(entries)]
                held = entries[0].shape[1]
                if held > HELD // 2:
                    yield _packed(entries[0], buckets)
                    entries, held = [], 0
        if entries:
            yield _packed(_summed(entries), buckets)

    return run


def _merger(folder: str, buckets: int):
    """Writes the weights of each group of a task's rows, which come in order of groups."""
    width = _width(buckets)

    def written(group: int, counts: np.ndarray) -> pa.RecordBatch:
        with committed(f"{folder}/{group}") as out:
            out.write((np.log1p(counts[1]) - np.log1p(counts[0])).astype("<f4").tobytes())
        return pa.RecordBatch.from_arrays([pa.array([x]) for x in (group, int(counts[0].sum()), int(counts[1].sum()))], names=["group", "raw", "target"])

    def run(batches):
        now, counts = None, None
        for batch in batches:
            for group, run in zip(batch.column("group").to_pylist(), batch.column("run")):
                if group != now:
                    if now is not None:
                        yield written(now, counts)
                    now, counts = group, np.zeros((2, width), dtype=np.int64)
                table = _unpacked(run.as_buffer())
                counts[:, table[0]] += table[1:]
        if now is not None:
            yield written(now, counts)

    return run


@dataclass(frozen=True)
class Trusted:
    """Hashed ids of the documents labelled good, sorted, in a file of shared storage.

    Those at even places give the target counts, those at odd places are held out.
    """

    uri: str
    size: int

    def among(self, hashed: pa.Array, half: int) -> np.ndarray:
        known = _mapped(self.uri, np.dtype("<i8"), self.size, [(self.uri, 0)])
        values = hashed.fill_null(0).to_numpy(zero_copy_only=False)
        if not self.size:
            return np.zeros(len(values), dtype=bool)
        at = np.minimum(np.searchsorted(known, values), self.size - 1)
        return (known[at] == values) & (at % 2 == half) & hashed.is_valid().to_numpy(zero_copy_only=False)


def _joined(batches):
    for batch in batches:
        yield pa.RecordBatch.from_arrays([pa.array([np.ascontiguousarray(batch.column("hashed").to_numpy()).tobytes()], pa.binary())], names=["ids"])


def _trusted(labels: DataFrame, uri: str) -> Trusted:
    good = labels.where("doc_id is not null and quality is not null").groupBy("doc_id").agg(F.min("quality").alias("quality")).where("quality = 1")
    ids, size = good.select(_hashed()).distinct().orderBy("hashed").mapInArrow(_joined, "ids binary"), 0
    with committed(uri) as out:
        for row in ids.toLocalIterator():
            out.write(bytes(row.ids))
            size += len(row.ids) // 8
    return Trusted(uri, size)


def _hashed():
    """A 64-bit number per id, different for different ids."""
    own = F.col("doc_id").cast("long")
    return F.when(own.isNotNull(), F.xxhash64(own)).alias("hashed")


def _base_failed(found: dict[str, np.ndarray], rules: Rules) -> np.ndarray:
    return (found["n_words"] < rules.min_words) | (100 * found["n_repeat_words"] > rules.max_repeat_percent * found["n_words"])


def _trusted_scorer(rules: Rules, trusted: Trusted, weights: Weights):
    """Scores of the held-out documents that the base rules let through."""

    def run(batches):
        for batch in batches:
            picked = batch.filter(pa.array(trusted.among(batch.column("hashed"), 1)))
            for part in kernel.slices([picked]):
                found, words, hashes = measures(*kernel.utf8(part.column("text")), rules.window)
                score = weights.scores(words, hashes)
                yield pa.RecordBatch.from_arrays([pa.array(score[~_base_failed(found, rules)])], names=["score"])

    return run


_MEASURED = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words"]


def _judge(rules: Rules, weights: Weights, threshold: float, rows_too: bool):
    def run(batches):
        for part in kernel.slices(batches):
            found, words, hashes = measures(*kernel.utf8(part.column("text")), rules.window)
            score = weights.scores(words, hashes)
            failed = _base_failed(found, rules)
            kept = ~failed & (score >= threshold)
            if rows_too:
                yield part.filter(pa.array(kept))
            else:
                yield pa.RecordBatch.from_arrays(
                    [part.column("doc_id").cast(pa.int64()), *(pa.array(found[x]) for x in _MEASURED), pa.array(failed), pa.array(kept), pa.array(score)],
                    names=["doc_id", *_MEASURED, "base_failed", "kept", "score"],
                )

    return run


def _model(docs: DataFrame, labels: DataFrame, rules: Rules) -> tuple[Weights, float]:
    """The weights, and the threshold."""
    ship(docs.sparkSession)
    texts = docs.select(_hashed(), F.col("text").cast("string").alias("text"))
    trusted = _trusted(labels, fresh_path(docs.sparkSession, "quality-trusted"))
    buckets = rules.buckets or 1 << max(0, math.ceil(math.log2(max(1.0, distinct_grams(texts) / rules.load))))
    folder = fresh_path(docs.sparkSession, "quality-weights")
    runs = texts.mapInArrow(_counter(trusted, buckets), "group long, run binary").repartition("group").sortWithinPartitions("group")
    groups = runs.mapInArrow(_merger(folder, buckets), "group long, raw long, target long").toPandas()
    raw, target = (int(groups[x].sum()) for x in ("raw", "target"))
    weights = Weights(folder, tuple(sorted(groups["group"].tolist())), buckets, math.log(raw + buckets) - math.log(target + buckets))
    scores = texts.mapInArrow(_trusted_scorer(rules, trusted, weights), "score double")
    low, middle = scores.agg(F.percentile("score", F.lit(rules.quantile)), F.percentile("score", F.lit(0.5))).first()
    return weights, float("-inf") if low is None else low - rules.margin * (middle - low)


def quality(docs: DataFrame, labels: DataFrame, rules: Rules = Rules()) -> DataFrame:
    """Counts, base verdict, verdict and score of each document."""
    weights, threshold = _model(docs, labels, rules)
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    kinds = ", ".join(f"{x} long" for x in _MEASURED)
    return texts.mapInArrow(_judge(rules, weights, threshold, False), f"doc_id long, {kinds}, base_failed boolean, kept boolean, score double")


def keep_good(docs: DataFrame, labels: DataFrame, rules: Rules = Rules()) -> DataFrame:
    """The rows of ``docs``, all columns as they are, whose text is kept."""
    weights, threshold = _model(docs, labels, rules)
    return docs.mapInArrow(_judge(rules, weights, threshold, True), docs.schema)
