"""Queries of the corpus operators over the whole tables, and their SQL twins."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import chat, decontamination, langid, minhash, pieces, quality_rules, sharding, suffixes, toxicity, warc
from .common import read_table


def _over(table: str, f: Callable[[DataFrame], DataFrame]) -> Callable[[SparkSession, str], DataFrame]:
    return lambda spark, sf_dir: f(read_table(spark, sf_dir, table))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_byte_birnn_language": _over("documents", langid.identify),
        "op2_preference_formatting": _over("conversations", chat.preference_query),
        "op3_boosted_toxicity": lambda spark, d: toxicity.toxicity(read_table(spark, d, "documents"), read_table(spark, d, "labels")),
        "op4_bounded_ring_sharding": _over("documents", sharding.assign_shards),
        "op5_streaming_viterbi_pieces": _over("documents", pieces.encode_documents),
        "op6_suffix_dedup": _over("documents", suffixes.remove_repeats),
        "op7_hyperminhash_near_dedup": _over("documents", minhash.near_duplicates),
        "op8_warc_capture_index": _over("pages", warc.round_trip),
        "op9_benchmark_decontamination": lambda spark, d: decontamination.decontaminate(read_table(spark, d, "documents"), read_table(spark, d, "benchmark")),
        "op10_quality_rules": _over("documents", quality_rules.apply_rules),
    }


def oracle_sql() -> dict[str, str]:
    return {
        "op2_preference_formatting": chat.ORACLE,
        "op7_hyperminhash_near_dedup": minhash.ORACLE,
        "op8_warc_capture_index": warc.ORACLE,
        "op9_benchmark_decontamination": decontamination.ORACLE,
        "op10_quality_rules": quality_rules.ORACLE,
    }
