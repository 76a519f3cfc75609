"""All queries of the engine and their DuckDB twins. Query modules add to the register when imported."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

_QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
_SQL: dict[str, str] = {}


def query(sql: str | None = None, name: str | None = None):
    """Register a function (spark, sf_dir) -> DataFrame, with the SQL that gives the same rows."""

    def add(f):
        key = name or f.__name__
        _QUERIES[key] = f
        if sql:
            _SQL[key] = sql
        return f

    return add


def _load() -> None:
    from forestbalance.plans import queries_experiments, queries_graph, queries_mesh, queries_methods, queries_relational, queries_stream  # noqa: F401


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    from forestbalance.plans.queries_methods import method_comparison

    return method_comparison(spark, sf_dir)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    _load()
    return dict(_QUERIES)


def oracle_sql() -> dict[str, str]:
    _load()
    return dict(_SQL)
