"""All registered queries with their DuckDB SQL."""

from __future__ import annotations

from outerskew.catalog import joins, measures, streams, surroundings


def entries() -> dict:
    """name -> (query, SQL or None)."""
    return joins.entries() | measures.entries() | surroundings.entries() | streams.entries()


def queries() -> dict:
    return {k: f for k, (f, _) in entries().items()}


def oracle_sql() -> dict[str, str]:
    return {k: sql for k, (_, sql) in entries().items() if sql}
