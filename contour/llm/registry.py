"""Queries and SQL twins of this subpackage."""

from __future__ import annotations

from importlib import import_module

# query name -> module; the module has query(spark, sf_dir) and, where SQL can express it, SQL.
MODULES = {
    "op1_media": "op1_media",
    "op2_language": "op2_langid",
    "op3_toxicity": "op3_toxicity",
    "op4_mixing": "op4_mixing",
    "op5_ngram_jaccard": "op5_jaccard",
    "op6_chat": "op6_chat",
    "op7_fingerprint": "op7_fingerprint",
    "op8_secrets": "op8_secrets",
    "op9_quality": "op9_quality",
    "op10_bpe": "op10_bpe",
}


def queries() -> dict:
    return {name: import_module(f"contour.llm.{m}").query for name, m in MODULES.items()}


def oracle_sql() -> dict:
    found = {name: getattr(import_module(f"contour.llm.{m}"), "SQL", None) for name, m in MODULES.items()}
    return {k: v for k, v in found.items() if v}
