"""All queries of the library by name, each with the SQL that gives the same rows where SQL can."""

from __future__ import annotations

import importlib
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from .session import ship

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}
#: Modules that register queries.
MODULES = ("plans.graph_queries", "plans.workloads", "plans.relational", "plans.stream_queries")


def register(name: str, sql: str | None = None):
    """Register a function (spark, sf_dir) → DataFrame, with its SQL."""

    def put(f):
        def run(spark: SparkSession, sf_dir: str) -> DataFrame:
            ship(spark)
            return f(spark, sf_dir)

        run.__name__, run.__doc__ = name, f.__doc__
        QUERIES[name] = run
        if sql:
            ORACLES[name] = sql
        return f

    return put


def load() -> None:
    for m in MODULES:
        importlib.import_module(f"densegraph.{m}")
