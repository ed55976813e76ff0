"""Distances and pre-transforms as column expressions."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from undertow.sources.chunks import CHUNK


def l2sq(a: Column | str, b: Column | str) -> Column:
    """Squared Euclidean distance of two arrays of equal length."""
    terms = F.zip_with(a, b, lambda x, y: (x - y) * (x - y))
    return F.aggregate(terms, F.lit(0.0), lambda s, z: s + z.cast("double"))


def l2(a: Column | str, b: Column | str) -> Column:
    return F.sqrt(l2sq(a, b))


def eps_match(a: Column | str, b: Column | str, eps: float) -> Column:
    """Whether two arrays lie within ``eps``, ends included."""
    return l2sq(a, b) <= eps * eps


def over_last(seqs: DataFrame, m: int, total: Column, size: int = CHUNK) -> DataFrame:
    """``seqs`` with ``v``, a window aggregate over each entry and up to m-1 before it. An entry also goes to the next
    chunk of ``size`` entries (or more than one) if that begins within m-1 of it, so no task holds a whole sequence."""
    own = F.floor((F.col("pos") - 1) / size)
    dealt = seqs.withColumn("own", own).withColumn("chunk_no", F.explode(F.sequence(own, F.floor((F.col("pos") + m - 2) / size))))
    w = Window.partitionBy("sid", "chunk_no").orderBy("pos").rowsBetween(-(m - 1), 0)
    return dealt.withColumn("v", total.over(w)).where("own = chunk_no").drop("own", "chunk_no")


def pre_moving_avg(seqs: DataFrame, m: int, value: str = "iv") -> DataFrame:
    """Each entry's mean with up to m-1 entries before it, as ``v``."""
    return over_last(seqs, m, F.avg(value))


def pre_shift_scale(seqs: DataFrame, a: float, b: float, value: str = "iv") -> DataFrame:
    """``a * value + b`` as ``v``."""
    return seqs.withColumn("v", F.col(value) * a + b)


def pre_normalise(seqs: DataFrame, value: str = "iv") -> DataFrame:
    """Each sequence shifted to mean 0 and scaled to deviation 1 as ``v``; a constant sequence becomes 0. Moments
    are grouped sums joined back, so one long sequence is no single task."""
    moments = seqs.groupBy("sid").agg(F.avg(value).alias("mean"), F.stddev_pop(value).alias("sd"))
    joined = seqs.join(moments, "sid")
    return joined.withColumn("v", F.when(F.col("sd") > 0, (F.col(value) - F.col("mean")) / F.col("sd")).otherwise(0.0)).drop("mean", "sd")


def register(spark: SparkSession) -> None:
    """SQL names: ``ts_included_windows(off, length, w)``, ``ts_l2``, ``ts_haar`` and ``ts_dft``."""
    from undertow.functions.udfs import dft_udf, haar_udf, l2_udf

    spark.sql("create or replace temporary function ts_included_windows(off bigint, l bigint, w bigint) returns bigint return greatest(0, (off + l - 1) div w - (off + w - 2) div w)")
    spark.udf.register("ts_l2", l2_udf)
    spark.udf.register("ts_haar", haar_udf(6))
    spark.udf.register("ts_dft", dft_udf(6))
