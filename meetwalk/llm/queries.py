"""The queries of the training-data operators, and their SQL where it can express them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from meetwalk.llm import bpe, embedding_dedup, exact_dedup, language_id, license_scan, line_dedup, mixing, secret_scan, simhash, substring_dedup

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    f.__name__: f
    for f in (
        mixing.op1_mix_sources,
        exact_dedup.op2_exact_dedup,
        line_dedup.op3_line_dedup,
        secret_scan.op4_secret_scan,
        language_id.op5_language_id,
        embedding_dedup.op6_embedding_near_dedup,
        substring_dedup.op7_substring_dedup,
        bpe.op8_bpe_round_trip,
        license_scan.op9_license_scan,
        simhash.op10_simhash_near_dedup,
    )
}

ORACLE_SQL: dict[str, str] = {
    "op2_exact_dedup": exact_dedup.OP2_SQL,
    "op3_line_dedup": line_dedup.OP3_SQL,
    "op4_secret_scan": secret_scan.oracle_sql(),
    "op6_embedding_near_dedup": embedding_dedup.OP6_SQL,
    "op9_license_scan": license_scan.oracle_sql(),
}
