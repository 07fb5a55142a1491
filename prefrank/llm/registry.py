"""The queries of this subpackage and the SQL they are held against."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from prefrank.llm import chat, decontaminate, fingerprints, language_id, line_dedup, near_dedup, packing, pii, quality, substrings


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_tool_calls": chat.op1_tool_calls,
        "op2_best_two_fit": packing.op2_best_two_fit,
        "op3_line_dedup": line_dedup.op3_line_dedup,
        "op4_minhash_near_dedup": near_dedup.op4_minhash_near_dedup,
        "op5_suffix_dedup": substrings.op5_suffix_dedup,
        "op6_pu_quality": quality.op6_pu_quality,
        "op7_decontaminate": decontaminate.op7_decontaminate,
        "op8_scaled_sketch": fingerprints.op8_scaled_sketch,
        "op9_language_id": language_id.op9_language_id,
        "op10_pii": pii.op10_pii,
    }


def oracle_sql() -> dict[str, str]:
    return {
        "op1_tool_calls": chat.OP1_SQL,
        "op3_line_dedup": line_dedup.OP3_SQL,
        "op4_minhash_near_dedup": near_dedup.OP4_SQL,
        "op7_decontaminate": decontaminate.OP7_SQL,
    }
