"""Whole-number sequences made of the given tables: ``sid string, pos bigint, iv bigint``, positions from 1.

A long sequence is numbered in two passes: counts and sums of each time bucket, then their running totals (a row
for each bucket) joined to row numbers and running sums inside the buckets. No task orders a whole sequence.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from undertow.functions.columns import over_last, pre_normalise, pre_shift_scale
from undertow.sources.tables import read_table

LORDER = ["l_shipdate", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice"]


def whole(x: Column) -> Column:
    return F.round(x).cast("bigint")


def numbered(df: DataFrame, bucket: Column, order: list[str], step: Column) -> DataFrame:
    """``df`` with ``pos`` (its place in the order), ``step`` and ``total`` (the running sum of steps). ``bucket``
    must rise with the order."""
    d = df.withColumn("__b", bucket).withColumn("step", step)
    totals = d.groupBy("__b").agg(F.count("*").alias("n"), F.sum("step").alias("s"))
    before = Window.partitionBy(F.lit(0)).orderBy("__b").rowsBetween(Window.unboundedPreceding, -1)
    base = totals.select("__b", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("n0"), F.coalesce(F.sum("s").over(before), F.lit(0)).alias("s0"))
    inside = Window.partitionBy("__b").orderBy(*order)
    running = inside.rowsBetween(Window.unboundedPreceding, Window.currentRow)
    placed = d.withColumn("r", F.row_number().over(inside)).withColumn("run", F.sum("step").over(running))
    return placed.join(base, "__b").withColumn("pos", F.col("n0") + F.col("r")).withColumn("total", F.col("s0") + F.col("run")).drop("__b", "n0", "s0", "r", "run")


def balance(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Smooth and wandering: running sum of centred order totals, in thousands."""
    orders = read_table(spark, sf_dir, "orders")
    n = numbered(orders, F.to_date("o_orderdate"), ["o_orderdate", "o_orderkey"], whole((F.col("o_totalprice") - 250750) / 1000))
    return n.select(F.lit("balance").alias("sid"), "pos", F.col("total").alias("iv"))


def walk(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A walk of bounded steps: running sum of centred line prices, in thousands."""
    lines = read_table(spark, sf_dir, "lineitem")
    n = numbered(lines, F.to_date("l_shipdate"), LORDER, whole((F.col("l_extendedprice") - 52950) / 1000))
    return n.select(F.lit("walk").alias("sid"), "pos", F.col("total").alias("iv"))


def _events(spark: SparkSession, sf_dir: str) -> DataFrame:
    events = read_table(spark, sf_dir, "events")
    return numbered(events, F.date_trunc("hour", "ts"), ["ts", "event_id"], F.lit(0))


def periodic(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Large changes between neighbours that repeat after 1000 entries, and jitter."""
    r = F.pmod("pos", F.lit(1000))
    iv = 40 * F.pmod(r * 37, F.lit(101)) + 10 * F.abs(r - 500) + whole(F.col("value"))
    return _events(spark, sf_dir).select(F.lit("periodic").alias("sid"), "pos", iv.cast("bigint").alias("iv"))


def noise(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Values without structure, in hundredths."""
    return _events(spark, sf_dir).select(F.lit("noise").alias("sid"), "pos", whole(F.col("value") * 100).alias("iv"))


def _keyed(df: DataFrame, key: str, order: list[str], iv: Column) -> DataFrame:
    pos = F.row_number().over(Window.partitionBy(key).orderBy(*order)).cast("bigint")
    return df.select(F.col(key).cast("string").alias("sid"), pos.alias("pos"), iv.alias("iv"))


def by_supplier(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _keyed(read_table(spark, sf_dir, "lineitem"), "l_suppkey", LORDER, whole(F.col("l_extendedprice")))


def by_user(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _keyed(read_table(spark, sf_dir, "events"), "user_id", ["ts", "event_id"], whole(F.col("value") * 100))


def by_type(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _keyed(read_table(spark, sf_dir, "events"), "event_type", ["ts", "event_id"], whole(F.col("value") * 100))


def word_lengths(texts: DataFrame, key: str) -> DataFrame:
    """Lengths of the white-space separated tokens of each text, in order."""
    token = F.posexplode(F.split("text", r"\s+")).alias("i", "token")
    return texts.select(F.col(key).cast("string").alias("sid"), token).select("sid", (F.col("i") + 1).cast("bigint").alias("pos"), F.length("token").cast("bigint").alias("iv"))


def doc_words(spark: SparkSession, sf_dir: str) -> DataFrame:
    return word_lengths(read_table(spark, sf_dir, "documents"), "doc_id")


def moving_sum(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Eight times the moving average over eight entries of ``balance``, in whole numbers."""
    return over_last(balance(spark, sf_dir), 8, F.sum("iv")).select("sid", "pos", F.col("v").alias("iv"))


def shifted(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``balance`` shifted and scaled."""
    return pre_shift_scale(balance(spark, sf_dir), 3, -7).select("sid", "pos", F.col("v").cast("bigint").alias("iv"))


def normalised(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Prices by supplier, each sequence at mean 0 and deviation 1, in thousandths."""
    return pre_normalise(by_supplier(spark, sf_dir)).select("sid", "pos", whole(F.col("v") * 1000).alias("iv"))


WORKLOADS = {"balance": balance, "walk": walk, "periodic": periodic, "noise": noise, "supplier": by_supplier, "user": by_user, "type": by_type, "words": doc_words, "moving": moving_sum, "shifted": shifted, "normalised": normalised}
