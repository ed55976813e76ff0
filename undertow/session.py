"""The folder that all executors share, and tables written there."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession

#: Makes Spark delete a query's shuffle files when it ends, not when the driver happens to collect its plan.
CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"

_own: dict[str, str] = {}


def shared_dir(spark: SparkSession) -> str:
    """The folder of ``spark.checkpoint.dir``; on a local master without that setting, a temporary one."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if base:
        return base.rstrip("/")
    context = spark.sparkContext
    if not context.master.startswith("local") or context.master.startswith("local-cluster"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that every executor can reach")
    if context.applicationId not in _own:
        _own[context.applicationId] = made = tempfile.mkdtemp(prefix="undertow-")
        atexit.register(shutil.rmtree, made, ignore_errors=True)
    return "file://" + _own[context.applicationId]


def new_path(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark)}/undertow/{name}-{uuid.uuid4().hex}"


def tidy(spark: SparkSession) -> None:
    """Once the driver's JVM has taken half of the heap that it may have, collects its garbage and gives the rest back. The
    JVM would sooner grow to all of it, and Spark drops broadcasts and shuffles when their handles are collected."""
    heap = spark._jvm.java.lang.Runtime.getRuntime()
    if 2 * heap.totalMemory() > heap.maxMemory():
        spark._jvm.java.lang.System.gc()


@contextmanager
def freed(spark: SparkSession) -> Iterator[None]:
    """Queries that run inside leave no shuffle files behind and the driver's garbage is collected after them (``tidy``); for
    writes whose result is read from then on."""
    before = spark.conf.get(CLEANUP, "false")
    spark.conf.set(CLEANUP, "true")
    try:
        yield
    finally:
        spark.conf.set(CLEANUP, before)
        tidy(spark)


def materialise(df: DataFrame, name: str) -> DataFrame:
    """``df`` written as Parquet to the shared folder and read again, so that lineage ends there."""
    path = new_path(df.sparkSession, name)
    with freed(df.sparkSession):
        df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)
