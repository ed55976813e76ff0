"""Every query of the library by name, and the same in SQL where SQL can state it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from undertow.queries import matching, relational, streams


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return matching.QUERIES | relational.QUERIES | streams.QUERIES


def oracle_sql() -> dict[str, str]:
    return matching.SQL | relational.SQL | streams.SQL
