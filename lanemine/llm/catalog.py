"""The registered queries of this subpackage and their SQL oracles."""

from __future__ import annotations

from lanemine.llm import chat_format, decontamination, embedding_dedup, packing, quality, sharding, simhash_dedup, substring_dedup, suffix_dedup, token_counts


def queries() -> dict:
    return {
        "op1_packing": packing.op1_packing,
        "op2_sharding": sharding.op2_sharding,
        "op3_quality_classifier": quality.op3_quality_classifier,
        "op4_substring_dedup": substring_dedup.op4_substring_dedup,
        "op5_token_counts": token_counts.op5_token_counts,
        "op6_chat_format": chat_format.op6_chat_format,
        "op7_simhash_near_dedup": simhash_dedup.op7_simhash_near_dedup,
        "op8_benchmark_decontamination": decontamination.op8_benchmark_decontamination,
        "op9_suffix_dedup": suffix_dedup.op9_suffix_dedup,
        "op10_embedding_near_dedup": embedding_dedup.op10_embedding_near_dedup,
    }


def oracle_sql() -> dict:
    return {
        "op4_substring_dedup": substring_dedup.SQL,
        "op6_chat_format": chat_format.SQL,
        "op8_benchmark_decontamination": decontamination.SQL,
        "op9_suffix_dedup": suffix_dedup.SQL,
        "op10_embedding_near_dedup": embedding_dedup.SQL,
    }
