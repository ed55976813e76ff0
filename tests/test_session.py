from __future__ import annotations

import os
from types import SimpleNamespace

import pytest
from pyspark.sql import functions as F

from undertow.session import CLEANUP, materialise, tidy


def test_a_written_table_leaves_no_shuffle_files(spark):
    folders = [f.getAbsolutePath() for f in spark.sparkContext._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager().localDirs()]
    files = lambda: {f for top in folders for _, _, names in os.walk(top) for f in names if f.startswith("shuffle_")}
    before = files()
    df = spark.range(2000).withColumn("h", F.xxhash64("id")).repartition(3, "h")
    made = materialise(df.join(df.groupBy("h").count(), "h"), "made")
    assert not files() - before
    assert made.count() == 2000
    assert spark.conf.get(CLEANUP, "false") == "false"


@pytest.mark.parametrize(("taken", "collected"), [(300, 0), (400, 1)])
def test_garbage_is_collected_once_half_of_the_heap_is_taken(taken, collected):
    calls = []
    heap = SimpleNamespace(totalMemory=lambda: taken, maxMemory=lambda: 750)
    lang = SimpleNamespace(Runtime=SimpleNamespace(getRuntime=lambda: heap), System=SimpleNamespace(gc=lambda: calls.append(1)))
    tidy(SimpleNamespace(_jvm=SimpleNamespace(java=SimpleNamespace(lang=lang))))
    assert len(calls) == collected
