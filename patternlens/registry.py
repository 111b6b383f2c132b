"""All queries of the pattern engine and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from patternlens.plans import methods, relational, workloads


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events to states: share of time of each state of the planted trace."""
    return methods.m_share(spark, sf_dir)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return methods.QUERIES | workloads.QUERIES | relational.QUERIES


def oracle_sql() -> dict[str, str]:
    return methods.SQL | workloads.SQL | relational.SQL
