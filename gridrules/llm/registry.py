"""Queries of this subpackage and their SQL, for the entry module."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from gridrules.llm import chat, packing, pieces, pii, pivots, simhash, substring_dedup, topk, toxicity, url_filter

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_topk": topk.query,
    "op2_chat": chat.query,
    "op3_pivots": pivots.query,
    "op4_simhash": simhash.query,
    "op5_pii": pii.query,
    "op6_suffix_array": substring_dedup.query,
    "op7_sentencepiece": pieces.query,
    "op8_packing": packing.query,
    "op9_toxicity": toxicity.query,
    "op10_url_filter": url_filter.query,
}
ORACLE_SQL: dict[str, str] = {
    "op1_topk": topk.SQL,
    "op2_chat": chat.SQL,
    "op3_pivots": pivots.SQL,
    "op5_pii": pii.SQL,
    "op10_url_filter": url_filter.SQL,
}
