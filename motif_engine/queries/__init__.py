"""The queries that the driver runs, and their DuckDB counterparts."""

from __future__ import annotations


def graph_queries() -> dict:
    from .graph import QUERIES

    return QUERIES


def graph_sql() -> dict:
    from .sql import SQL

    return SQL
