"""Queries by name, each a function of a State, with its checking SQL if there is one."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from tablesolve.scenario import State, with_state

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}


def query(sql: str | None = None, h: int = 1, name: str | None = None):
    """Registers a function of a State; sql follows the state views of capacity factor h."""

    def add(f: Callable[[State], DataFrame]):
        own = name or f.__name__
        QUERIES[own] = lambda spark, sf_dir: f(State(spark, sf_dir, h))
        if sql is not None:
            SQL[own] = with_state(sql, h)
        return f

    return add
