"""Where queries and their SQL are entered by name."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}


def query(sql: str | None = None, name: str | None = None):
    """Enter a function under its name, or another; ``sql`` is what DuckDB runs to the same result."""

    def enter(f):
        key = name or f.__name__
        if key in QUERIES:
            raise ValueError(f"{key} is there already")
        QUERIES[key] = f
        if sql is not None:
            SQL[key] = sql
        return f

    return enter
