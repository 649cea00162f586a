"""All queries of the engine and their SQL."""

from __future__ import annotations

from tailsieve.plans import method_queries, relational_queries
from tailsieve.plans.method_queries import flagship  # noqa: F401


def queries() -> dict:
    return method_queries.Q | relational_queries.Q


def oracle_sql() -> dict[str, str]:
    return method_queries.SQL | relational_queries.SQL
