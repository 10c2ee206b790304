"""Queries by name, each with the SQL that must give the same rows where there is such SQL."""

from __future__ import annotations

from tilelake.plans import index_queries, layout_queries, run_queries

MODULES = [layout_queries, run_queries, index_queries]


def queries() -> dict:
    return {name: q for m in MODULES for name, q in m.QUERIES.items()}


def oracles() -> dict:
    return {name: q for m in MODULES for name, q in m.ORACLES.items()}
