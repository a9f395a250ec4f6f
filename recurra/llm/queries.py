"""The corpus operators as named queries, with SQL where SQL can express them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from recurra.llm import embedding_dups, license_scan, lm_scoring, mixing, packing, pii, quality, simhash, substring_dedup, token_counts

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_token_counts": token_counts.query,
    "op2_mixing": mixing.query,
    "op3_lm_scoring": lm_scoring.query,
    "op4_quality": quality.query,
    "op5_pii": pii.query,
    "op6_substring_dedup": substring_dedup.query,
    "op7_license_scan": license_scan.query,
    "op8_simhash": simhash.query,
    "op9_packing": packing.query,
    "op10_embedding_dups": embedding_dups.query,
}
ORACLES: dict[str, str] = {"op7_license_scan": license_scan.ORACLE_SQL, "op10_embedding_dups": embedding_dups.ORACLE_SQL}
