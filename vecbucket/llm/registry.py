"""Queries of the training-data operators and the SQL that they are held against."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

import corpus_pipeline
from vecbucket.llm import bpe, chat_format, license_scan, near_dedup, packing, pii, quality_model, quality_rules, substring_index, va_search


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_pii_pseudonyms": pii.query,
        "op2_bpe_round_trip": bpe.query,
        "op3_quality_rules": quality_rules.query,
        "op4_fingerprint_index": substring_index.query,
        "op5_chat_prefix_target": chat_format.query,
        "op6_attention_quality": quality_model.query,
        "op7_license_sentences": license_scan.query,
        "op8_va_file_search": va_search.query,
        "op9_minhash_near_dedup": near_dedup.query,
        "op10_order_preserving_packing": packing.query,
        "pipeline": corpus_pipeline.run,
    }


def oracle_sql() -> dict[str, str]:
    return {
        "op3_quality_rules": quality_rules.ORACLE,
        "op4_fingerprint_index": substring_index.ORACLE,
        "op5_chat_prefix_target": chat_format.ORACLE,
        "op8_va_file_search": va_search.ORACLE,
        "op9_minhash_near_dedup": near_dedup.ORACLE,
    }
