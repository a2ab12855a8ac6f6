"""The corpus operators' queries and SQL, by name."""

from __future__ import annotations

import importlib

#: query name -> module of this subpackage that holds it
MODULES = {
    "op1_toxicity": "op1_toxicity",
    "op2_substring_dedup": "op2_substring_dedup",
    "op3_benchmark_decontamination": "op3_benchmark_decontamination",
    "op4_language_model": "op4_language_model",
    "op5_minhash_near_dedup": "op5_minhash_near_dedup",
    "op6_token_counts": "op6_token_counts",
    "op7_quality_classifier": "op7_quality_classifier",
    "op8_best_fit_packing": "op8_best_fit_packing",
    "op9_quality_rules": "op9_quality_rules",
    "op10_html_extraction": "op10_html_extraction",
}


def queries() -> dict:
    return {name: getattr(importlib.import_module(f"topgrove.llm.{module}"), name) for name, module in MODULES.items()}


def oracle_sql() -> dict[str, str]:
    return dict(importlib.import_module("topgrove.llm.oracles").SQL)
