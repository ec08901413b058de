"""Names of queries, what runs them, and their DuckDB equivalents."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

Query = Callable[[SparkSession, str], DataFrame]
_all: dict[str, tuple[Query, str | None]] = {}


def query(name: str, sql: str | None = None):
    """Register a function of (spark, sf_dir) under a name, with the SQL that must give the same rows."""
    def keep(fn: Query) -> Query:
        add(name, fn, sql)
        return fn

    return keep


def add(name: str, fn: Query, sql: str | None = None) -> None:
    if name in _all:
        raise ValueError(f"{name} is registered twice")
    _all[name] = (fn, sql)


def queries() -> dict[str, Query]:
    return {name: fn for name, (fn, _) in _all.items()}


def oracle_sql() -> dict[str, str]:
    return {name: sql for name, (_, sql) in _all.items() if sql}
