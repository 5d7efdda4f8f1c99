"""The queries of this subpackage and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from weavesample.llm import contamination, exact, jaccard, mixing, quality, secrets, sharding, substrings, toxicity, urls


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_secret_scan": secrets.query,
        "op2_decontamination": contamination.query,
        "op3_toxicity": toxicity.query,
        "op4_substring_dedup": substrings.query,
        "op5_jaccard_join": jaccard.query,
        "op6_exact_dedup": exact.query,
        "op7_quality": quality.query,
        "op8_url_filters": urls.query,
        "op9_mixing": mixing.query,
        "op10_sharding": sharding.query,
    }


def oracle_sql() -> dict[str, str]:
    return {
        "op1_secret_scan": secrets.ORACLE,
        "op2_decontamination": contamination.ORACLE,
        "op4_substring_dedup": substrings.ORACLE,
        "op5_jaccard_join": jaccard.ORACLE,
        "op6_exact_dedup": exact.ORACLE,
        "op8_url_filters": urls.ORACLE,
        "op9_mixing": mixing.ORACLE,
        "op10_sharding": sharding.ORACLE,
    }
