"""Every query of the graph engine, with its SQL next to it."""

from __future__ import annotations

import re
from collections.abc import Callable

from pyspark.sql import functions as F

_QUERIES: dict[str, Callable] = {}
_SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    """Registers a function (spark, sf_dir) -> DataFrame under ``name``."""

    def add(f):
        _QUERIES[name] = f
        if sql:
            _SQL[name] = sql
        return f

    return add


def every(condition: str) -> str:
    """Stands for a condition on starts where all starts are wanted."""
    return "true"


def starts(name: str, sql: str, by: str | None = None, *others: str):
    """Registers a function (spark, sf_dir, part) -> DataFrame over all starts.

    ``part`` takes each condition with which the function could be kept to some starts; here it always gives ``true``.  Of
    each ``by`` the query gives the rows and a sum of codes of ``others`` in them, or without ``by`` all rows as they are.
    """
    whole = re.sub(r"\b[\w.]+ % \d+ = 0", "true", sql)
    code = "0"
    for c in others:
        code = f"({code} * 31 + coalesce({c}, -1))"
    code = f"sum({code} % 1000003)"

    def add(f):
        def all_starts(spark, d):
            out = f(spark, d, every)
            return out.groupBy(by).agg(F.count(F.lit(1)).alias("n"), F.expr(code).alias("code")) if by else out

        return query(name, f"SELECT {by}, count(*) n, {code}::BIGINT AS code FROM ({whole}) GROUP BY 1" if by else whole)(all_starts)

    return add


def queries() -> dict[str, Callable]:
    from . import queries as _  # noqa: F401  registers them

    return _QUERIES


def oracle_sql() -> dict[str, str]:
    queries()
    return _SQL
