"""Queries of the training-data operators and their DuckDB counterparts."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import exact_dedup, line_dedup, lm_ppm, media, mixing, near_dup, piece_dropout, sharding, toxicity, url_filter


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_hash_tree": sharding.op1_hash_tree,
        "op2_url_filter": url_filter.op2_url_filter,
        "op3_cuckoo_dedup": exact_dedup.op3_cuckoo_dedup,
        "op4_merge_dropout": piece_dropout.op4_merge_dropout,
        "op5_ordinal_toxicity": toxicity.op5_ordinal_toxicity,
        "op6_signature_media": media.op6_signature_media,
        "op7_ipf_mixing": mixing.op7_ipf_mixing,
        "op8_ppm_scores": lm_ppm.op8_ppm_scores,
        "op9_minhash_components": near_dup.op9_minhash_components,
        "op10_line_spread": line_dedup.op10_line_spread,
    }


def oracle_sql() -> dict[str, str]:
    return {
        "op1_hash_tree": sharding.oracle(),
        "op2_url_filter": url_filter.oracle(),
        "op3_cuckoo_dedup": exact_dedup.ORACLE,
        "op7_ipf_mixing": mixing.oracle(),
        "op10_line_spread": line_dedup.ORACLE,
    }
