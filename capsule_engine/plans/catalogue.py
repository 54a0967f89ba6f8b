"""Registry of the engine's own queries and of their SQL."""

from __future__ import annotations

from . import capsule_queries, relational_queries, stream_queries


def queries() -> dict:
    return capsule_queries.QUERIES | relational_queries.QUERIES | stream_queries.QUERIES


def oracle_sql() -> dict:
    return capsule_queries.SQL | relational_queries.SQL | stream_queries.SQL
