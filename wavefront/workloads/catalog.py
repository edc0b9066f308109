"""Queries by key, each with the SQL another engine can run on the same tables (None where SQL cannot say it)."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

Query = Callable[[SparkSession, str], DataFrame]

QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}


def add(key: str, query: Query, sql: str | None = None) -> None:
    if key in QUERIES:
        raise ValueError(f"{key} is taken")
    QUERIES[key] = query
    if sql is not None:
        ORACLES[key] = sql.strip()


def named(key: str, sql: str | None = None):
    def register(query: Query) -> Query:
        add(key, query, sql)
        return query

    return register
