"""Queries and SQL of this subpackage."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import bpe, decontam, licenses, quality, repetition, secrets, sharding, simhash, substrings, tokencount

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_decontamination": decontam.op1_decontamination,
    "op2_substring_dedup": substrings.op2_substring_dedup,
    "op3_secret_scan": secrets.op3_secret_scan,
    "op4_token_counts": tokencount.op4_token_counts,
    "op5_simhash_near_dedup": simhash.op5_simhash_near_dedup,
    "op6_bpe": bpe.op6_bpe,
    "op7_quality_classifier": quality.op7_quality_classifier,
    "page_quality": quality.page_quality,
    "op8_license_scan": licenses.op8_license_scan,
    "op9_quality_rules": repetition.op9_quality_rules,
    "op10_sharding": sharding.op10_sharding,
}

ORACLES: dict[str, str] = {"op1_decontamination": decontam.SQL, "op8_license_scan": licenses.SQL, "op10_sharding": sharding.SQL}
