"""The registered queries of the training-data operators; SQL equivalents where SQL can express the operator."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from dagview.llm import bpe, compression_quality, decontam, langid, neardup, pii, quality_rules, records, secrets, toxicity


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_pii_pseudonyms": pii.op1_pii_pseudonyms,
        "op2_pu_toxicity": toxicity.op2_pu_toxicity,
        "op3_bpe_roundtrip": bpe.op3_bpe_roundtrip,
        "op4_compression_quality": compression_quality.op4_compression_quality,
        "op5_secret_scan": secrets.op5_secret_scan,
        "op6_quality_rules": quality_rules.op6_quality_rules,
        "op7_language_id": langid.op7_language_id,
        "op8_token_records": records.op8_token_records,
        "op9_benchmark_leaks": decontam.op9_benchmark_leaks,
        "op10_near_duplicates": neardup.op10_near_duplicates,
        "langid_pages": langid.langid_pages,
    }


def oracle_sql() -> dict[str, str]:
    return {}
