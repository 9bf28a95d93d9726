"""Queries of the training-data operators and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from corekb.llm import chat, classifier, decontamination, fm_dedup, lm_scoring, minhash, mixing, pii, quality_rules, suffix_dedup


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_suffix_dedup": suffix_dedup.op1_suffix_dedup,
        "op2_substring_dedup": fm_dedup.op2_substring_dedup,
        "op3_quality_rules": quality_rules.op3_quality_rules,
        "op4_lm_scoring": lm_scoring.op4_lm_scoring,
        "op5_quality_classifier": classifier.op5_quality_classifier,
        "op6_minhash": minhash.op6_minhash,
        "op7_decontamination": decontamination.op7_decontamination,
        "op8_chat": chat.op8_chat,
        "op9_mix": mixing.op9_mix,
        "op10_pii": pii.op10_pii,
    }


def oracle_sql() -> dict[str, str]:
    return {
        "op2_substring_dedup": fm_dedup.OP2_SQL,
        "op3_quality_rules": quality_rules.OP3_SQL,
        "op4_lm_scoring": lm_scoring.OP4_SQL,
        "op6_minhash": minhash.OP6_SQL,
        "op7_decontamination": decontamination.OP7_SQL,
        "op8_chat": chat.OP8_SQL,
        "op9_mix": mixing.OP9_SQL,
    }
