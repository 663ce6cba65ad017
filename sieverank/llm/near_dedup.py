"""Near-duplicate documents by fast similarity sketches.

A sketch has ``bands * rows`` coordinates.  In round ``i`` every shingle is
hashed anew; during the first ``t`` rounds the hash picks the coordinate, in
the following ``t`` rounds round ``i`` fills coordinate ``i - t``.  A coordinate
keeps its least (round, hash), so it is filled after at most ``2 t`` rounds and
rounds beyond the one that filled the last coordinate change nothing.  Equal
coordinates occur with probability equal to the Jaccard similarity, with
concentration as for independent permutations.

Plan, for links ``100 * |A & B| >= percent * |A | B|``:

1. one Arrow pass: set size, 128-bit set digest, one key per band;
2. equal sets collapse to their least doc_id (a partial aggregate);
3. a representative's company is the number of bucket mates over its buckets;
   each one is paired with the hub of most company in any of its buckets, and
   the pairs are verified on full sets;
4. verified pairs are contracted to components.  Only buckets that still hold
   several components go on: there, members outside the bucket's largest
   component meet the members of other components, which are verified too
   unless parity bitmaps of the sets prove them apart.
   Pairs inside one component need no test, so copies are never expanded, and
   no pair of different components that shares a bucket goes untested.

Defined cases: a null or wordless text has the empty set and links with
nothing; fewer words than a shingle make one shingle; repeated rows with the
same doc_id are one document (the first text in sort order); a null doc_id is
not a document and is left out; other columns of the input are ignored.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..cluster import ship
from . import kernel
from .components import components, forest_roots
from .store import materialise, unused_names

#: 1 - (1 - 0.75**6)**56 > 0.99998: chance that a pair at the threshold shares a bucket.
BANDS, ROWS = 56, 6
PARITY_WORDS = 16


def sketch(values: np.ndarray, size: int) -> np.ndarray:
    """``size`` coordinates of a non-empty set of 64-bit hashes."""
    out = np.full(size, np.iinfo(np.uint64).max, dtype=np.uint64)
    at, ahead = 0, math.ceil(1.1 * size * (math.log(size) + 1) / len(values))
    while at < size:
        upto = min(size, at + max(1, min(ahead, 1 + 65536 // len(values))))
        rounds = np.arange(at, upto, dtype=np.uint64)
        hashed = kernel.mix(values[None, :] + kernel.mix(rounds + np.uint64(77))[:, None])
        bins = (hashed >> np.uint64(32)) % np.uint64(size)
        rank = (rounds[:, None] << np.uint64(48)) | (kernel.mix(hashed) >> np.uint64(16))
        np.minimum.at(out, bins.ravel().astype(np.intp), rank.ravel())
        if out.max() != np.iinfo(np.uint64).max:
            return out
        at = upto
    for j in np.flatnonzero(out == np.iinfo(np.uint64).max):
        hashed = kernel.mix(values + kernel.mix(np.array([size + j + 77], dtype=np.uint64)))
        out[j] = (np.uint64(size + j) << np.uint64(48)) | (kernel.mix(hashed) >> np.uint64(16)).min()
    return out


def band_keys(coordinates: np.ndarray, bands: int) -> np.ndarray:
    """One 64-bit key per band, the band's number mixed in."""
    grid = kernel.mix(coordinates).reshape(bands, -1)
    acc = np.arange(1, bands + 1, dtype=np.uint64)
    for column in grid.T:
        acc = kernel.mix(acc * np.uint64(0xD1342543DE82EF95) + column)
    return acc


def parity(values: np.ndarray) -> np.ndarray:
    """Bitmap in which each member of the set flips one bit.

    Bits that differ between two sets' bitmaps come from members of one set
    alone, so there are at most as many as the symmetric difference is large.
    """
    bits = np.bincount((values & np.uint64(64 * PARITY_WORDS - 1)).astype(np.int64), minlength=64 * PARITY_WORDS) & 1
    return np.packbits(bits.astype(np.uint8)).view(np.int64)


def _signer(words: int, bands: int, rows: int):
    def run(batches):
        for part in kernel.slices(batches):
            sizes, high, low, keys, parities = [], [], [], [], []
            for values in kernel.shingle_sets(*kernel.utf8(part.column("text")), words):
                sizes.append(len(values))
                parities.append(parity(values))
                if not len(values):
                    high.append(0), low.append(0), keys.append(np.empty(0, np.int64))
                    continue
                digest = xxhash.xxh3_128_intdigest(values.tobytes())
                high.append((digest >> 64) - 2**63), low.append((digest & (2**64 - 1)) - 2**63)
                keys.append(band_keys(sketch(values, bands * rows), bands).view(np.int64))
            flat = np.concatenate(keys) if keys else np.empty(0, np.int64)
            ends = np.cumsum([0, *map(len, keys)]).astype(np.int32)
            yield pa.RecordBatch.from_arrays(
                [
                    part.column("doc_id").cast(pa.int64()), pa.array(sizes, pa.int64()), pa.array(high, pa.int64()), pa.array(low, pa.int64()),
                    pa.ListArray.from_arrays(pa.array(ends), pa.array(flat)), pa.array(parities, pa.list_(pa.int64())),
                ],
                names=["doc_id", "n_shingles", "high", "low", "keys", "parity"],
            )

    return run


def _setter(words: int):
    def run(batches):
        for part in kernel.slices(batches):
            found = [x.tobytes() for x in kernel.shingle_sets(*kernel.utf8(part.column("text")), words)]
            yield pa.RecordBatch.from_arrays([part.column("doc_id").cast(pa.int64()), pa.array(found, pa.binary())], names=["doc_id", "members"])

    return run


def _judge(percent: int):
    def run(batches):
        for batch in batches:
            verdicts = []
            for a, b in zip(batch.column("a_set"), batch.column("b_set")):
                x, y = np.frombuffer(a.as_buffer(), np.uint64), np.frombuffer(b.as_buffer(), np.uint64)
                shared = len(np.intersect1d(x, y, assume_unique=True))
                verdicts.append(100 * shared >= percent * (len(x) + len(y) - shared) and shared > 0)
            yield pa.RecordBatch.from_arrays([batch.column("a"), batch.column("b"), pa.array(verdicts, pa.bool_())], names=["a", "b", "linked"])

    return run


def near_duplicates(docs: DataFrame, words: int = 5, percent: int = 75, bands: int = BANDS, rows: int = ROWS) -> DataFrame:
    """(doc_id, n_shingles, component_id, kept) of each document of ``docs``."""
    ship(docs.sparkSession)
    texts = _one_text_each(docs)
    signed = materialise(texts.mapInArrow(_signer(words, bands, rows), "doc_id long, n_shingles long, high long, low long, keys array<long>, parity array<long>"), "sketches")
    plain = signed.select("doc_id", "high", "low", "n_shingles")

    groups = materialise(plain.where("n_shingles > 0").groupBy("high", "low").agg(F.min("doc_id").alias("rep")), "copies")
    reps = signed.where("n_shingles > 0").join(groups.select(F.col("rep").alias("doc_id"), "high", "low"), ["doc_id", "high", "low"], "left_semi")
    members = materialise(reps.select("doc_id", "n_shingles", F.explode("keys").alias("bucket")), "buckets")
    full = materialise(members.groupBy("bucket").agg(F.count("*").alias("n")).where("n > 1"), "full-buckets")
    shared = materialise(members.join(full, "bucket"), "shared")
    company = materialise(shared.groupBy("doc_id").agg((-F.sum("n")).alias("rank")), "company")
    ranked = materialise(shared.join(company, "doc_id"), "ranked")
    hubs = materialise(ranked.groupBy("bucket").agg(F.min(F.struct("rank", "doc_id", "n_shingles")).alias("hub")), "hubs")
    hubs = hubs.select("bucket", F.col("hub.rank").alias("hub_rank"), F.col("hub.doc_id").alias("hub"), F.col("hub.n_shingles").alias("hub_size"))

    fits = lambda x, y: F.least(x, y) * 100 >= F.greatest(x, y) * percent  # noqa: E731  else no overlap is enough
    first = (
        ranked.join(hubs, "bucket").where(fits("n_shingles", "hub_size") & (F.col("doc_id") != F.col("hub")))
        .groupBy("doc_id").agg(F.min(F.struct("hub_rank", "hub")).alias("h")).select(F.col("h.hub").alias("a"), F.col("doc_id").alias("b"))
    )
    judged = _verify(texts, materialise(first, "pairs"), words, percent)
    roots = forest_roots(judged.where("linked"), "b", "a")

    rest = _across(shared, roots, signed, judged, percent)
    if not rest.isEmpty():
        of = lambda x: roots.select(F.col("vertex").alias(x), F.col("root").alias(f"{x}_root"))
        links = _verify(texts, rest, words, percent).where("linked").join(of("a"), "a", "left").join(of("b"), "b", "left")
        links = materialise(links.select(F.coalesce("a_root", "a").alias("x"), F.coalesce("b_root", "b").alias("y")), "root-links")
        if not links.isEmpty():
            merged = materialise(components(links, "x", "y").toDF("root", "top"), "merged")
            roots = roots.join(merged, "root", "full").select(F.coalesce("vertex", "root").alias("vertex"), F.coalesce("top", "root").alias("root"))
            roots = materialise(roots, "roots")
    least = materialise(roots.groupBy("root").agg(F.min("vertex").alias("least")), "least")
    named = roots.join(least, "root").select(F.col("vertex").alias("rep"), "least")

    found = plain.join(groups, ["high", "low"], "left").join(named, "rep", "left")
    component = F.coalesce(F.when(F.col("n_shingles") > 0, F.coalesce("least", "rep")), F.col("doc_id"))
    return found.select("doc_id", "n_shingles", component.alias("component_id"), (component == F.col("doc_id")).alias("kept"))


def without_copies(docs: DataFrame, words: int = 5, percent: int = 75) -> DataFrame:
    """The rows of ``docs``, all columns as they are, of one document per group.

    Rows that share a doc_id stay or go together; rows without one stay.
    """
    (own,) = unused_names(docs, "gone")
    gone = materialise(near_duplicates(docs, words, percent).where("not kept").select(F.col("doc_id").alias(own)), "copies-gone")
    return docs.join(gone, F.col("doc_id").cast("long") == F.col(own), "left_anti")


def _one_text_each(docs: DataFrame) -> DataFrame:
    """(doc_id, text) with one row per doc_id, the least text of its rows.

    Only the texts of repeated doc_ids are brought together.
    """
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).where("doc_id is not null")
    again = materialise(texts.groupBy("doc_id").count().where("count > 1").select("doc_id"), "repeated-ids")
    if again.isEmpty():
        return texts
    least = materialise(texts.join(again, "doc_id", "left_semi").groupBy("doc_id").agg(F.min("text").alias("text")), "repeated-texts")
    return texts.join(again, "doc_id", "left_anti").union(least)


def _verify(texts: DataFrame, pairs: DataFrame, words: int, percent: int) -> DataFrame:
    """(a, b, linked) of each pair, decided on the two full shingle sets."""
    wanted = materialise(pairs.select(F.col("a").alias("doc_id")).union(pairs.select(F.col("b").alias("doc_id"))).distinct(), "wanted")
    chosen = texts.join(wanted, "doc_id", "left_semi")
    sets = materialise(chosen.mapInArrow(_setter(words), "doc_id long, members binary"), "sets")
    side = lambda x: sets.select(F.col("doc_id").alias(x), F.col("members").alias(f"{x}_set"))
    joined = pairs.join(side("a"), "a").join(side("b"), "b").select("a", "b", "a_set", "b_set")
    return materialise(joined.mapInArrow(_judge(percent), "a long, b long, linked boolean"), "judged")


def _across(shared: DataFrame, roots: DataFrame, signed: DataFrame, judged: DataFrame, percent: int) -> DataFrame:
    """Untested pairs (a, b) of different components that share a bucket.

    The parity bitmaps bound the sets' symmetric difference from below, so a
    pair that they rule out cannot reach the threshold.
    """
    member = (
        shared.select("bucket", "doc_id").join(roots.withColumnRenamed("vertex", "doc_id"), "doc_id", "left").withColumn("root", F.coalesce("root", "doc_id"))
    )
    sized = member.groupBy("bucket", "root").agg(F.count("*").alias("n"))
    split = sized.groupBy("bucket").agg(F.count("*").alias("roots"), F.max(F.struct("n", "root")).alias("top")).where("roots > 1")
    split = materialise(split.select("bucket", F.col("top.root").alias("top")), "split-buckets")
    open_ = materialise(member.join(split, "bucket"), "open-members")
    parity = [F.col("parity")[k].alias(f"p{k}") for k in range(PARITY_WORDS)]
    marks = signed.join(open_.select("doc_id").distinct(), "doc_id", "left_semi")
    marks = materialise(marks.select("doc_id", "n_shingles", *parity), "marks")
    open_ = materialise(open_.join(marks, "doc_id"), "open-members")
    few = open_.where("root <> top").drop("top")
    few = few.select("bucket", *(F.col(c).alias(f"x_{c}") for c in few.columns if c != "bucket"))
    differ = sum((F.bit_count(F.col(f"p{k}").bitwiseXOR(F.col(f"x_p{k}"))) for k in range(1, PARITY_WORDS)), F.bit_count(F.col("p0").bitwiseXOR(F.col("x_p0"))))
    near = differ * (100 + percent) <= (F.col("n_shingles") + F.col("x_n_shingles")) * (100 - percent)
    pairs = few.join(open_, "bucket").where((F.col("x_root") != F.col("root")) & near)
    pairs = pairs.select(F.least("x_doc_id", "doc_id").alias("a"), F.greatest("x_doc_id", "doc_id").alias("b")).distinct()
    done = judged.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"))
    return materialise(pairs.join(done, ["a", "b"], "left_anti"), "open-pairs")
