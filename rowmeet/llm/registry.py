"""Queries and SQL of this subpackage, as __spark_entry__.py adds them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from rowmeet.llm import exact_dedup, language_id, licences, media, mixing, ngram_join, packing, pseudonyms, tool_calls, training_order

Query = Callable[[SparkSession, str], DataFrame]


def queries() -> dict[str, Query]:
    return {
        "op1_tool_call_linking": tool_calls.op1_tool_call_linking,
        "op2_best_fit_packing": packing.op2_best_fit_packing,
        "op3_exact_dedup": exact_dedup.op3_exact_dedup,
        "op4_training_order": training_order.op4_training_order,
        "op5_pii_pseudonyms": pseudonyms.op5_pii_pseudonyms,
        "op6_media_columns": media.op6_media_columns,
        "op7_language_id": language_id.op7_language_id,
        "op8_ngram_jaccard_join": ngram_join.op8_ngram_jaccard_join,
        "op9_mix_sources": mixing.op9_mix_sources,
        "op10_license_scan": licences.op10_license_scan,
    }


def oracle_sql() -> dict[str, str]:
    return {
        "op1_tool_call_linking": tool_calls.OP1_SQL,
        "op3_exact_dedup": exact_dedup.OP3_SQL,
        "op8_ngram_jaccard_join": ngram_join.OP8_SQL,
        "op9_mix_sources": mixing.OP9_SQL,
    }
