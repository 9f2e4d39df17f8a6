"""Queries of this subpackage for the driver's entry file, and the SQL that checks them."""

from __future__ import annotations

from importlib import import_module

#: op number -> module and function, imported when asked for
OPERATORS = {
    "op1_spot_signatures": "spots",
    "op2_best_fit_packing": "packing",
    "op3_license_scan": "licenses",
    "op4_posting_list_search": "neighbours",
    "op5_chat_formatting": "chat",
    "op6_toxicity": "toxicity",
    "op7_source_mixing": "mixing",
    "op8_ring_sharding": "sharding",
    "op9_minhash_components": "minhash",
    "op10_token_counts": "tokens",
}


def _query(name: str, module: str):
    def query(spark, sf_dir):
        return getattr(import_module(f"{__package__}.{module}"), name)(spark, sf_dir)

    query.__name__ = name
    return query


def queries() -> dict:
    return {name: _query(name, module) for name, module in OPERATORS.items()}


def oracle_sql() -> dict[str, str]:
    from .oracles import SQL

    return dict(SQL)
