"""All queries of the graph engine by name."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import graph_queries, relational


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return graph_queries.QUERIES | relational.QUERIES


def oracle_sql() -> dict[str, str]:
    return graph_queries.ORACLE | relational.ORACLE
