"""All registered graph queries with their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from frontier.plans import relational, searches


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return searches.QUERIES | relational.QUERIES


def oracle_sql() -> dict[str, str]:
    return searches.SQL | relational.SQL
