"""Queries of the training-data operators and, where SQL can express them, their SQL."""

from __future__ import annotations

from importlib import import_module

NAMES = {
    "op1_quality_rules": "quality",
    "op2_decontaminate": "decontaminate",
    "op3_substring_dedup": "substring",
    "op4_best_fit_packing": "packing",
    "op5_lm_scoring": "language_model",
    "op6_line_dedup": "line_dedup",
    "op7_secret_scan": "secrets",
    "op8_minhash_dedup": "minhash",
    "op9_toxicity": "toxicity",
    "op10_pii": "pii",
}


def queries() -> dict:
    return {name: getattr(import_module(f"{__package__}.{module}"), name) for name, module in NAMES.items()}


def oracle_sql() -> dict[str, str]:
    from . import oracles

    return dict(oracles.SQL)
