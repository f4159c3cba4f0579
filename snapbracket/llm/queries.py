"""The registered queries of this package and, where SQL can say the same, their SQL."""

from __future__ import annotations

from importlib import import_module

_WHERE = {
    "op9_jaccard_join": "jaccard_join",
    "op10_best_fit_packing": "packing",
    "op7_ppm_scoring": "ppm",
    "op1_toxicity": "toxicity",
    "op2_token_counts": "token_counts",
    "op4_url_filter": "url_filter",
    "op6_secrets": "secrets_scan",
    "op5_pii": "pii",
    "op3_decontaminate": "decontaminate",
    "op8_quality_rules": "quality_rules",
}


_SQL = ("op3_decontaminate", "op9_jaccard_join",)


def queries() -> dict:
    return {name: getattr(import_module(f"snapbracket.llm.{module}"), name) for name, module in _WHERE.items()}


def oracle_sql() -> dict[str, str]:
    return {name: _oracle(name) for name in _SQL}


def _oracle(name: str) -> str:
    return import_module(f"snapbracket.llm.{_WHERE[name]}").ORACLE
