"""Named queries and the SQL that must return the same rows."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLE_SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None) -> Callable[[Query], Query]:
    def add(fn: Query) -> Query:
        if name in QUERIES:
            raise ValueError(f"{name} is registered twice")
        QUERIES[name] = fn
        if sql is not None:
            ORACLE_SQL[name] = sql
        return fn

    return add


#: Queries over some ids, held against SQL that is too slow for whole tables: for tests alone, never registered.
FIXTURES: dict[str, Query] = {}
FIXTURE_SQL: dict[str, str] = {}


def fixture(name: str, sql: str) -> Callable[[Query], Query]:
    def add(fn: Query) -> Query:
        FIXTURES[name], FIXTURE_SQL[name] = fn, sql
        return fn

    return add


def r6(c: str | Column, name: str | None = None) -> Column:
    """Rounded to six decimals, never a negative zero."""
    col = F.col(c) if isinstance(c, str) else c
    return (F.round(col, 6) + 0.0).alias(name or c)


def s6(expression: str, name: str) -> str:
    return f"round({expression}, 6) + 0.0 AS {name}"
