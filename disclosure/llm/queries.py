"""The ten queries and their SQL."""

from __future__ import annotations

from importlib import import_module

_HOMES = {
    "op1_repeats": "repeats",
    "op2_url_filter": "url_filter", "op3_shard": "shard", "op4_pack": "pack", "op5_simhash": "simhash", "op6_toxicity": "toxicity", "op7_decontaminate": "decontaminate",
    "op8_secrets": "secrets", "op9_exact_dedup": "exact", "op10_language": "language",
}


def _modules():
    return {name: import_module(f"disclosure.llm.{home}") for name, home in _HOMES.items()}


def queries() -> dict:
    return {name: getattr(module, name) for name, module in _modules().items()}


def oracle_sql() -> dict[str, str]:
    return {k: v for module in _modules().values() for k, v in module.SQL.items()}
