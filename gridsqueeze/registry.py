"""Queries with their SQL: one declaration of the result's columns serves both sides.

Columns are declared as "name:type" with types l (bigint), d (double rounded to six
decimals), s (string) and b (boolean).
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gridsqueeze.operators.cells import r6

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}
_SQL = {"l": "CAST({0} AS BIGINT)", "d": "floor(CAST({0} AS DOUBLE)*1e6+0.5)/1e6", "s": "CAST({0} AS VARCHAR)", "b": "CAST({0} AS BOOLEAN)"}


def _typed(df: DataFrame, cols: list[tuple[str, str]]) -> DataFrame:
    of = {"l": lambda c: c.cast("long"), "d": lambda c: r6(c.cast("double")), "s": lambda c: c.cast("string"), "b": lambda c: c.cast("boolean")}
    return df.select(*[of[k](F.col(n)).alias(n) for n, k in cols])


def query(cols: str, sql: str | None = None, name: str | None = None):
    """Registers a function of (spark, sf_dir) as a query, with DuckDB SQL for the same rows if there is any."""
    spec = [tuple(c.split(":")) for c in cols.split()]

    def add(f):
        key = name or f.__name__
        QUERIES[key] = lambda spark, sf_dir: _typed(f(spark, sf_dir), spec)
        if sql is not None:
            ORACLES[key] = f"SELECT {', '.join(f'{_SQL[k].format(n)} AS {n}' for n, k in spec)} FROM ({sql}) AS result_rows"
        return f

    return add
