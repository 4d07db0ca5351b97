"""Queries of the training-data operators, by the names the driver uses."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import byte_bpe, chat_format, language_id, ngram_join, source_mix, spot_signatures, threshold_search, token_count, token_store, toxicity


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_token_store": token_store.query,
        "op2_threshold_search": threshold_search.query,
        "op3_token_count": token_count.query,
        "op4_toxicity": toxicity.query,
        "op5_language_id": language_id.query,
        "op6_source_mix": source_mix.query,
        "op7_byte_bpe": byte_bpe.query,
        "op8_ngram_join": ngram_join.query,
        "op9_chat_format": chat_format.query,
        "op10_spot_signatures": spot_signatures.query,
    }


def oracle_sql() -> dict[str, str]:
    return {"op2_threshold_search": threshold_search.ORACLE, "op8_ngram_join": ngram_join.ORACLE}
