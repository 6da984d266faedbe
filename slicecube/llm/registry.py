"""Queries of the training-data operators and their SQL, added to the entry point when this subpackage is there."""

from __future__ import annotations

import importlib

#: module and query, in the order of the operators; a query's SQL is its module's constant ORACLE_SQL.
MODULES = {
    "toxicity": "op2_toxicity",
    "quality": "op8_quality",
    "decontaminate": "op1_decontamination",
    "masked_lm": "op5_lm_scoring",
    "line_dedup": "op6_line_dedup",
    "chat": "op9_chat",
    "run_index": "op10_run_index",
    "simhash": "op3_simhash",
    "neighbours": "op4_neighbours",
    "packing": "op7_packing",
}


def _modules() -> dict:
    return {query: importlib.import_module(f"{__package__}.{name}") for name, query in MODULES.items()}


def queries() -> dict:
    return {query: getattr(module, query) for query, module in _modules().items()}


def oracle_sql() -> dict[str, str]:
    return {query: module.ORACLE_SQL for query, module in _modules().items() if hasattr(module, "ORACLE_SQL")}
