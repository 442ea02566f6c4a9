"""Every query of the resolution engine by name, with its SQL counterpart."""

from __future__ import annotations

from worldjoin import relational_queries, resolution_queries
from worldjoin.resolution_queries import flagship


def queries() -> dict:
    return relational_queries.Q | resolution_queries.Q


def oracle_sql() -> dict:
    return relational_queries.SQL | resolution_queries.SQL


__all__ = ["flagship", "oracle_sql", "queries"]
