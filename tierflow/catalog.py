"""Registered queries and their DuckDB counterparts."""

from __future__ import annotations

from tierflow.workloads import graphs, relational

PARTS = (graphs, relational)


def queries() -> dict:
    return {name: f for part in PARTS for name, f in part.QUERIES.items()}


def oracle_sql() -> dict[str, str]:
    return {name: text for part in PARTS for name, text in part.ORACLES.items()}
