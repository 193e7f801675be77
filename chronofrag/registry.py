"""Queries by name, each with the DuckDB SQL that gives the same rows, where there is one."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}


def register(name: str, run: Query, sql: str | None = None) -> None:
    if name in QUERIES:
        raise ValueError(f"{name} is there already")
    QUERIES[name] = run
    if sql:
        ORACLES[name] = sql


def query(sql: str | None = None, name: str | None = None):
    def add(run: Query) -> Query:
        register(name or run.__name__, run, sql)
        return run

    return add
