"""Joins that Spark has no operator for: as-of and range."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def asof_join(left: DataFrame, right: DataFrame, key: str, time: str, value: str, tie: str) -> DataFrame:
    """Each row of ``left`` with the ``value`` of the last row of ``right`` of its key at or before its time (ties:
    the larger value); null where there is none. One sort of both sides by key and time."""
    both = left.withColumn("__v", F.lit(None).cast(right.schema[value].dataType)).withColumn("__left", F.lit(True))
    others = right.select(key, time, F.col(value).alias("__v")).withColumn("__left", F.lit(False))
    rows = both.unionByName(others, allowMissingColumns=True)
    w = Window.partitionBy(key).orderBy(time, "__left", "__v").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return rows.withColumn(value, F.last("__v", ignorenulls=True).over(w)).where("__left").drop("__v", "__left")


def range_join(points: DataFrame, ranges: DataFrame, at: str, low: str, high: str, width: int, keys: list[str]) -> DataFrame:
    """Points inside ranges, ends included, of equal ``keys``. Ranges go to each stretch of ``width`` that they
    touch, points to their own, and the two meet by an equi-join; ``width`` near the usual range gives each range
    two stretches or so."""
    stretch = F.explode(F.sequence(F.floor(F.col(low) / width), F.floor(F.col(high) / width)))
    spread = ranges.withColumn("__s", stretch)
    placed = points.withColumn("__s", F.floor(F.col(at) / width))
    return placed.join(spread, [*keys, "__s"]).where(F.col(at).between(F.col(low), F.col(high))).drop("__s")
