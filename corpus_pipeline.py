"""Corpus cleaning from raw documents to token ids, stage by stage.

Every stage takes (spark, docs, sf_dir) and returns the whole of its result;
all but the last keep the columns of ``documents``.  ``run`` writes each
stage's result as a Parquet table in shared storage and reads it again for the
next one, so a lost executor costs part of one stage at most.

Defined cases, in all stages: other columns pass through as they are, whatever
their names, and an empty table gives an empty one.  A null or wordless text
fails the quality rules, so later stages meet it only when run by themselves:
it has no lines to drop, no copies and no leaks, and no ids.  Rows that share a
doc_id stay or go together among copies and are judged one by one elsewhere; a
null doc_id is no document's copy.  Of equal or near lines and documents the
earliest stays, by doc_id.
"""

from __future__ import annotations

from sieverank import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from sieverank.llm.bpe import encoded
from sieverank.llm.decontaminate import without_leaks
from sieverank.llm.line_dedup import deduplicated
from sieverank.llm.near_dedup import without_copies
from sieverank.llm.quality import keep_good
from sieverank.llm.store import materialise


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that pass the base rules and the likelihood ratio; without trusted labels, the base rules."""
    return keep_good(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))


def line_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every document, without the lines that an earlier line repeats; ``n_chars`` counted anew where it exists."""
    return deduplicated(docs)


def minhash_near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document, that of least doc_id, of each group of near copies."""
    return without_copies(docs)


def benchmark_decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that leak no benchmark item."""
    return without_leaks(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def bpe_encoding(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """(doc_id, n_tokens, ids_sha256, decoded_sha256, ids) of each document."""
    return encoded(docs, _tokenizer_assets.path("word_bpe_49k.json"))


STAGES = [
    ("quality_rules", quality_rules),
    ("line_dedup", line_dedup),
    ("minhash_near_dedup", minhash_near_dedup),
    ("benchmark_decontamination", benchmark_decontamination),
    ("bpe_encoding", bpe_encoding),
]

#: The likelihood ratio, the tiling and the merges have no SQL form.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = materialise(stage(spark, docs, sf_dir), f"pipeline-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
