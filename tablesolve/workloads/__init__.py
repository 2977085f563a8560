"""All queries of the decision engine and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from tablesolve.workloads import decisions, relational, scenarios, texts  # noqa: F401  they register their queries
from tablesolve.workloads._registry import QUERIES, SQL


def queries() -> dict[str, Callable]:
    return dict(QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(SQL)
