"""The queries of this package and their SQL, for the driver's entry module."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from kmergraph.llm import best_fit_packing, chat_format, ctw_scoring, fair_mixing, html_extraction, line_dedup, lz_fingerprint, ngram_jaccard, quality_rules, vector_sharding

Query = Callable[[SparkSession, str], DataFrame]


def queries() -> dict[str, Query]:
    return {
        "op1_lz_fingerprint": lz_fingerprint.op1_lz_fingerprint,
        "op10_line_dedup": line_dedup.op10_line_dedup,
        "op2_vector_sharding": vector_sharding.op2_vector_sharding,
        "op3_chat_format": chat_format.op3_chat_format,
        "op4_html_extraction": html_extraction.op4_html_extraction,
        "op5_ctw_scoring": ctw_scoring.op5_ctw_scoring,
        "op6_fair_mixing": fair_mixing.op6_fair_mixing,
        "op7_quality_rules": quality_rules.op7_quality_rules,
        "op8_best_fit_packing": best_fit_packing.op8_best_fit_packing,
        "op9_ngram_jaccard": ngram_jaccard.op9_ngram_jaccard,
    }


def oracle_sql() -> dict[str, str]:
    return {"op3_chat_format": chat_format.ORACLE_SQL, "op9_ngram_jaccard": ngram_jaccard.ORACLE_SQL}
