"""Queries of this subpackage: ten operators over their whole tables, and their SQL."""

from __future__ import annotations

import importlib

_MODULES = {
    "op1_decontamination": "decontamination",
    "op2_ngram_lm": "ngram_lm",
    "op3_exact_dedup": "exact_dedup",
    "op4_html_extraction": "html_extraction",
    "op5_bpe_codec": "bpe_codec",
    "op6_jaccard_join": "jaccard_join",
    "op7_quality_classifier": "quality_classifier",
    "op8_token_counts": "token_counts",
    "op9_warc_derivatives": "warc",
    "op10_substring_dedup": "substring_dedup",
}


def queries() -> dict:
    return {name: importlib.import_module(f"gridloom.llm.{m}").query for name, m in _MODULES.items()}


def oracle_sql() -> dict:
    found = {name: getattr(importlib.import_module(f"gridloom.llm.{m}"), "ORACLE", None) for name, m in _MODULES.items()}
    return {k: v for k, v in found.items() if v}
