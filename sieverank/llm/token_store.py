"""Token ids in binary shards: one zstandard frame per document, one shared dictionary.

A shard is a header, the frames in ascending doc_id order, an index with one
entry per document, and a footer::

    header  magic "SRTOK1\\0\\0", bytes per id (u4), 16 bytes of the dictionary's hash
    frame   ids as little-endian unsigned integers of that width, compressed alone
    index   per document: doc_id i8, offset u8, frame bytes u4, ids u4, flags u4
    footer  index offset u8, documents u8, ids u8, magic again

so that any one document costs one index entry and one frame.  The dictionary
lies beside the shards, named by its hash (xxh3-128), and readers refuse a
shard whose hash is not the dictionary's.  It is trained on the ids of at most
``sample_docs`` documents (those of least hashed id), at most ``sample_ids`` ids
of each; what it holds changes sizes only, never ids.

Plan: documents are range-partitioned by doc_id and sorted inside partitions;
each task encodes its rows and writes one shard under a name that depends on
the partition alone, so a repeated task replaces its shard by an equal one.
Only a manifest row per shard reaches the driver, where the starts of the
shards are summed up.

Defined cases: a null text is empty (its end id alone is stored); rows with a
null doc_id come first and keep the null; rows with one doc_id follow each
other in the order of their texts; an empty table gives a store without shards.
"""

from __future__ import annotations

import itertools
import struct
import zlib

import numpy as np
import pyarrow as pa
import xxhash
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..cluster import ship
from . import kernel, pieces
from .files import committed, random_access, read_bytes, write_bytes
from .library import description, library

MAGIC = b"SRTOK1\0\0"
HEADER, FOOTER = "<8sI16s", "<QQQ8s"
INDEX = np.dtype([("doc_id", "<i8"), ("offset", "<u8"), ("size", "<u4"), ("ids", "<u4"), ("flags", "<u4")])
NO_ID = 1
LEVEL = 3


def _dictionary(data: bytes) -> zstandard.ZstdCompressionDict | None:
    return zstandard.ZstdCompressionDict(data) if data else None


def _train(samples: list[bytes], size: int) -> bytes:
    try:
        return zstandard.train_dictionary(size, samples).as_bytes()
    except zstandard.ZstdError:  # too few samples: their own bytes serve as one
        return b"".join(samples)[-size:]


def _sampler(tokenizer, wanted, width: str, most: int):
    def run(batches):
        for batch in batches:
            ids = batch.column("doc_id").fill_null(0).to_numpy(zero_copy_only=False)
            for part in kernel.slices([batch.filter(pa.array(np.isin(ids, wanted.value)))], limit=pieces.SLICE_BYTES):
                rows = library(tokenizer).encode(part.column("text"))
                yield pa.RecordBatch.from_arrays([pa.array([x[:most].astype(width).tobytes() for x in rows], pa.binary())], names=["ids"])

    return run


def _writer(tokenizer, dictionary, folder: str, width: str, end_id: int):
    def run(batches):
        rows = (x for part in kernel.slices(batches, limit=pieces.SLICE_BYTES) for x in zip(part.column("doc_id").to_pylist(), library(tokenizer).encode(part.column("text"))))
        head = next(rows, None)
        if head is None:
            return
        raw = dictionary.value
        packer = zstandard.ZstdCompressor(level=LEVEL, dict_data=_dictionary(raw), write_content_size=True)
        name = f"shard-{TaskContext.get().partitionId():06d}.srtok"
        index, at, total = [], struct.calcsize(HEADER), 0
        with committed(f"{folder}/{name}") as out:
            out.write(struct.pack(HEADER, MAGIC, np.dtype(width).itemsize, xxhash.xxh3_128_digest(raw)))
            for doc_id, ids in itertools.chain([head], rows):
                stored = np.append(ids, np.uint32(end_id)).astype(width)
                frame = packer.compress(stored.tobytes())
                out.write(frame)
                index.append((doc_id or 0, at, len(frame), len(stored), NO_ID * (doc_id is None)))
                at, total = at + len(frame), total + len(stored)
            out.write(np.array(index, dtype=INDEX).tobytes())
            out.write(struct.pack(FOOTER, at, len(index), total, MAGIC))
        yield pa.RecordBatch.from_pylist([{"place": TaskContext.get().partitionId(), "name": name, "docs": len(index), "ids": total}])

    return run


def write_store(docs: DataFrame, folder: str, tokenizer_path: str, end_id: int = 0, sample_docs: int = 2000, sample_ids: int = 4096, dictionary_bytes: int = 65536) -> list[dict]:
    """Encode ``docs`` into shards below ``folder``; the manifest, in doc_id order."""
    spark = docs.sparkSession
    ship(spark)
    text = description(tokenizer_path)
    tokenizer = spark.sparkContext.broadcast(text)
    from tokenizers import Tokenizer

    width = "<u2" if max(Tokenizer.from_str(text).get_vocab_size(), end_id + 1) <= 1 << 16 else "<u4"
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    chosen = texts.select("doc_id").where("doc_id is not null").orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample_docs).toPandas()["doc_id"]
    wanted = spark.sparkContext.broadcast(np.unique(chosen.to_numpy(dtype=np.int64)))
    samples = sorted(bytes(r.ids) for r in texts.mapInArrow(_sampler(tokenizer, wanted, width, sample_ids), "ids binary").limit(2 * sample_docs).collect())
    raw = _train([x for x in samples if x], dictionary_bytes)
    dictionary = spark.sparkContext.broadcast(raw)
    write_bytes(f"{folder}/dictionary-{xxhash.xxh3_128_hexdigest(raw)}.zdict", raw)

    order = ["doc_id", F.xxhash64("text"), "text"]
    placed = texts.repartitionByRange("doc_id", F.xxhash64("text")).sortWithinPartitions(*order)
    rows = placed.mapInArrow(_writer(tokenizer, dictionary, folder, width, end_id), "place long, name string, docs long, ids long").collect()
    manifest, start = [], 0
    for r in sorted(rows, key=lambda r: r.place):
        manifest.append({"path": f"{folder}/{r.name}", "start": start, "dictionary": f"{folder}/dictionary-{xxhash.xxh3_128_hexdigest(raw)}.zdict"})
        start += r.ids
    return manifest


class Shard:
    """Random access to the documents of one shard file."""

    def __init__(self, uri: str, dictionary_uri: str):
        raw = read_bytes(dictionary_uri)
        self.file = random_access(uri)
        magic, self.width, digest = struct.unpack(HEADER, self.file.read_at(struct.calcsize(HEADER), 0))
        at, self.docs, self.ids, again = struct.unpack(FOOTER, self.file.read_at(struct.calcsize(FOOTER), self.file.size() - struct.calcsize(FOOTER)))
        if magic != MAGIC or again != MAGIC:
            raise ValueError(f"{uri} is not a complete shard")
        if digest != xxhash.xxh3_128_digest(raw):
            raise ValueError(f"{uri} was written with another dictionary")
        self.index = np.frombuffer(self.file.read_at(self.docs * INDEX.itemsize, at), INDEX)
        self.unpacker = zstandard.ZstdDecompressor(dict_data=_dictionary(raw))

    def document(self, k: int) -> np.ndarray:
        """uint32 ids of the ``k``-th document, its end id included."""
        entry = self.index[k]
        raw = self.unpacker.decompress(self.file.read_at(int(entry["size"]), int(entry["offset"])))
        ids = np.frombuffer(raw, f"<u{self.width}").astype("<u4")
        if len(ids) != entry["ids"]:
            raise ValueError("a frame's length differs from its index entry")
        return ids


_STORED = "doc_id long, start long, n_tokens long, ids_crc32 long"


def _reader(batches):
    for batch in batches:
        for row in batch.to_pylist():
            shard = Shard(row["path"], row["dictionary"])
            starts = row["start"] + np.concatenate(([0], np.cumsum(shard.index["ids"].astype(np.int64))))
            for lo in range(0, shard.docs, 4096):
                span = range(lo, min(lo + 4096, shard.docs))
                own = shard.index[span.start : span.stop]
                yield pa.RecordBatch.from_arrays(
                    [
                        pa.array(own["doc_id"].astype(np.int64), mask=(own["flags"] & NO_ID).astype(bool)), pa.array(starts[span.start : span.stop]),
                        pa.array(own["ids"].astype(np.int64)), pa.array([zlib.crc32(shard.document(k).tobytes()) for k in span], pa.int64()),
                    ],
                    names=["doc_id", "start", "n_tokens", "ids_crc32"],
                )


def read_store(spark: SparkSession, manifest: list[dict]) -> DataFrame:
    """(doc_id, start, n_tokens, ids_crc32) of each stored document."""
    ship(spark)
    if not manifest:
        return spark.createDataFrame([], _STORED)
    paths = spark.createDataFrame([(m["path"], m["start"], m["dictionary"]) for m in manifest], "path string, start long, dictionary string")
    return paths.repartitionByRange(len(manifest), "start").mapInArrow(_reader, _STORED)
