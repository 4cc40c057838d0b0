"""The registered queries with their SQL twins."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

Query = Callable[[SparkSession, str], DataFrame]
_queries: dict[str, Query] = {}
_sql: dict[str, str] = {}


def query(sql: str | None = None, name: str | None = None) -> Callable[[Query], Query]:
    """Registers ``f(spark, sf_dir)`` under its name, with the DuckDB text that gives the same rows."""

    def register(f: Query) -> Query:
        key = name or f.__name__
        if key in _queries:
            raise ValueError(f"{key} is registered already")
        _queries[key] = f
        if sql is not None:
            _sql[key] = sql
        return f

    return register


def load() -> tuple[dict[str, Query], dict[str, str]]:
    from treesearch import experiments, workloads  # noqa: F401
    from treesearch.operators import aggregates, collections, graphs, joins, scalars, scans, windows  # noqa: F401
    from treesearch.streaming import queries as streams  # noqa: F401

    return dict(_queries), dict(_sql)
