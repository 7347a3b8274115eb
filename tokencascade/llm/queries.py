"""Names under which the operators of this subpackage are registered, and their SQL where they have one."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import bpe, html_extract, language_id, mixing, near_duplicates, quality_rules, secret_scan, suffix_dedup, topk_search, toxicity

_MODULES = {
    "op1_mix_sources": mixing,
    "op2_near_duplicates": near_duplicates,
    "op3_secret_scan": secret_scan,
    "op4_suffix_dedup": suffix_dedup,
    "op5_quality_rules": quality_rules,
    "op6_topk_search": topk_search,
    "op7_html_extract": html_extract,
    "op8_toxicity": toxicity,
    "op9_bpe": bpe,
    "op10_language_id": language_id,
}


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {name: module.query for name, module in _MODULES.items()}


def oracle_sql() -> dict[str, str]:
    return {name: module.SQL for name, module in _MODULES.items() if getattr(module, "SQL", None)}
