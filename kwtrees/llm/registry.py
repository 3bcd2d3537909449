"""Queries of the training-data operators and their SQL."""

from __future__ import annotations

import importlib

_QUERIES = {
    "op1_decontaminate": "decontaminate",
    "op2_jaccard": "jaccard",
    "op3_bwt": "bwt",
    "op4_line_rules": "line_rules",
    "op5_packing": "packing",
    "op6_secrets": "secrets",
    "op7_token_store": "token_store",
    "op8_surrogates": "surrogates",
    "op9_toxicity": "toxicity",
    "op10_url_rules": "url_rules",
}


def queries() -> dict:
    return {name: getattr(importlib.import_module(f"{__package__}.{module}"), name) for name, module in _QUERIES.items()}


def oracle_sql() -> dict[str, str]:
    out = {}
    for name, module in _QUERIES.items():
        out |= {name: sql} if (sql := getattr(importlib.import_module(f"{__package__}.{module}"), "SQL", None)) else {}
    return out
