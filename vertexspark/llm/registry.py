"""Queries of this subpackage and their SQL; the entry module adds them if it can import this one."""

from __future__ import annotations

import importlib

#: query name -> (module, function, name of the SQL text or None)
QUERIES = {
    "op5_topk_search": ("topk_search", "op5", "SQL"),
    "op10_ngram_join": ("ngram_join", "op10", None),
    "op7_pii": ("pii", "op7", None),
    "op8_substring_dedup": ("substring_dedup", "op8", None),
    "op6_lm_scoring": ("lm_scoring", "op6", None),
    "op9_toxicity": ("toxicity", "op9", None),
    "op2_language_id": ("language_id", "op2", None),
    "op3_packing": ("packing", "op3", None),
    "op1_mixing": ("mixing", "op1", "SQL"),
    "op4_quality_rules": ("quality_rules", "op4", "SQL"),
}


def _module(name: str):
    return importlib.import_module(f"vertexspark.llm.{name}")


def queries() -> dict:
    return {q: getattr(_module(m), f) for q, (m, f, _) in QUERIES.items()}


def oracle_sql() -> dict[str, str]:
    return {q: getattr(_module(m), s) for q, (m, _, s) in QUERIES.items() if s}
