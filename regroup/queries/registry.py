"""Where modules of queries put them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLE_SQL: dict[str, str] = {}


def query(sql: str | None = None, name: str | None = None):
    """Register a function under its name, with its SQL."""

    def add(f):
        own = name or f.__name__
        QUERIES[own] = f
        if sql:
            ORACLE_SQL[own] = sql
        return f

    return add
