"""Queries of the corpus operators, and SQL for those that SQL can express."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_tool_call_linking(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .tool_calls import linked_turns

    return linked_turns(_table(spark, sf_dir, "conversations"))


def tool_results_without_call(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What ``op1_tool_call_linking`` leaves out: answers to turns that are not the user's."""
    from .tool_calls import orphan_results, turns_as_calls

    calls, results, _ = turns_as_calls(_table(spark, sf_dir, "conversations"))
    return orphan_results(calls, results).select("conv_id", "call_id", "turn")


def op2_warc_round_trip(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .store import fresh_path
    from .warc import read_archives, write_archives

    return read_archives(write_archives(_table(spark, sf_dir, "pages"), fresh_path(spark, "warc")))


def op3_bpe_transducer(spark: SparkSession, sf_dir: str) -> DataFrame:
    from sieverank import _tokenizer_assets

    from .bpe import encoded_digests

    return encoded_digests(_table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"))


def op4_minhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .near_dedup import near_duplicates

    return near_duplicates(_table(spark, sf_dir, "documents"))


def op5_token_id_store(spark: SparkSession, sf_dir: str) -> DataFrame:
    from sieverank import _tokenizer_assets

    from .store import fresh_path
    from .token_store import read_store, write_store

    folder = fresh_path(spark, "tokens")
    manifest = write_store(_table(spark, sf_dir, "documents"), folder, _tokenizer_assets.path("byte_bpe_50k.json"), end_id=0)
    return read_store(spark, manifest)


def op6_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    from sieverank import _tokenizer_assets

    from .token_spans import token_counts

    return token_counts(_table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.json"), ("source", "lang", "text"))


def op7_greedy_string_tiling(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .decontaminate import leaked_items

    return leaked_items(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "benchmark"))


def op8_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .secrets import secret_report

    return secret_report(_table(spark, sf_dir, "documents"))


def op9_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .quality import quality

    return quality(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "labels"))


def op10_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .line_dedup import line_decisions

    return line_decisions(_table(spark, sf_dir, "documents"))


def queries() -> dict:
    return {k: f for k, f in globals().items() if k.startswith(("op", "tool_")) and callable(f)}


def oracle_sql() -> dict[str, str]:
    from . import line_dedup, secrets, tool_calls, warc

    return {
        "op1_tool_call_linking": tool_calls.ORACLE,
        "tool_results_without_call": tool_calls.ORPHANS,
        "op2_warc_round_trip": warc.ORACLE,
        "op8_secret_scan": secrets.ORACLE,
        "op10_line_dedup": line_dedup.ORACLE,
    }
