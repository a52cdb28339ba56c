"""All queries over the given tables and their DuckDB equivalents."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import relational, study, workloads


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    return study.flagship(spark, sf_dir)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return study.QUERIES | workloads.QUERIES | relational.QUERIES


def oracle_sql() -> dict[str, str]:
    return study.SQL | workloads.SQL | relational.SQL
