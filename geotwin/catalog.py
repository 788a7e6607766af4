"""All registered queries of the engine and their DuckDB counterparts."""
from __future__ import annotations

from .plans import relational, workloads
from .streaming import streams

flagship = workloads.flagship


def queries() -> dict:
    return workloads.QUERIES | relational.QUERIES | streams.QUERIES


def oracle_sql() -> dict[str, str]:
    return workloads.SQL | relational.SQL | streams.SQL
