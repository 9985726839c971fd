"""The registered queries of this subpackage, and SQL for those that SQL can express."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from tidemark.llm import bpe, chat, licenses, media, mixing, quality, simhash, substrings, token_store, toxicity


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_byte_bpe": bpe.op1_byte_bpe,
        "op2_token_store": token_store.op2_token_store,
        "op3_pareto_mix": mixing.op3_pareto_mix,
        "op4_license_scan": licenses.op4_license_scan,
        "op5_media": media.op5_media,
        "op6_simhash": simhash.op6_simhash,
        "op7_chat": chat.op7_chat,
        "op8_toxicity": toxicity.op8_toxicity,
        "op9_substrings": substrings.op9_substrings,
        "op10_quality": quality.op10_quality,
    }


def oracle_sql() -> dict[str, str]:
    return {
        "op3_pareto_mix": mixing.ORACLE_MIX.format(documents="documents"), "op7_chat": chat.ORACLE_CHAT, "op9_substrings": substrings.ORACLE_SUBSTRINGS, "op10_quality": quality.oracle(),
    }
