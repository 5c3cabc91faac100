"""Queries and SQL of the training-data operators, collected from the operators' query modules."""

from __future__ import annotations

from . import queries_dedup, queries_filters, queries_text, queries_tokens

MODULES = (queries_tokens, queries_text, queries_dedup, queries_filters)


def queries() -> dict:
    return {k: f for m in MODULES for k, f in m.QUERIES.items()}


def oracle_sql() -> dict:
    return {k: s for m in MODULES for k, s in m.ORACLES.items()}
