"""Training-data operators; nothing else in the library imports this subpackage."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from cubeforge.llm import bpe, chat, lines, mixing, paragraphs, quality_rules, rule_ensemble, simhash, tiff, toxicity


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_chat_format": chat.op1_chat_format,
        "op2_simhash": simhash.op2_simhash,
        "op3_mixing": mixing.op3_mixing,
        "op4_tiff": tiff.op4_tiff,
        "op5_quality_rules": quality_rules.op5_quality_rules,
        "op6_quality_classifier": rule_ensemble.op6_quality_classifier,
        "op7_bpe": bpe.op7_bpe,
        "op8_toxicity": toxicity.op8_toxicity,
        "op9_paragraph_minhash": paragraphs.op9_paragraph_minhash,
        "op10_line_dedup": lines.op10_line_dedup,
    }


def oracle_sql() -> dict[str, str]:
    return {"op1_chat_format": chat.OP1_SQL, "op3_mixing": mixing.OP3_SQL, "op10_line_dedup": lines.OP10_SQL}
