"""The contract queries of the text operators, and DuckDB SQL where SQL can express them."""

from __future__ import annotations

import importlib

_QUERIES = {
    "op1_langid": ("langid", None),
    "op2_pii": ("pii", None),
    "op3_html": ("wrappers", None),
    "op4_substring_dedup": ("substrings", None),
    "op5_decontaminate": ("decontaminate", None),
    "op6_quality_rules": ("quality", None),
    "op7_lm_score": ("maxent", None),
    "op8_shingle_join": ("shinglejoin", None),
    "op9_mix": ("mixing", "OP9_SQL"),
    "op10_url_filter": ("urlfilter", None),
}


def queries() -> dict:
    return {name: getattr(importlib.import_module(f"{__package__}.{m}"), name) for name, (m, _) in _QUERIES.items()}


def oracle_sql() -> dict[str, str]:
    return {name: getattr(importlib.import_module(f"{__package__}.{m}"), sql) for name, (m, sql) in _QUERIES.items() if sql}
