from __future__ import annotations

import numpy as np

from undertow.functions.features import FeatureSpec
from undertow.operators.index import build_point_index
from undertow.operators.match import QuerySet, match_scan
from undertow.session import new_path
from undertow.sources.tables import from_arrays
from undertow.streaming import matching as st


def test_out_of_order_files_give_the_batch_results(spark, tmp_path):
    v = np.cumsum(np.random.default_rng(1).integers(-3, 4, 200))
    seqs = from_arrays(spark, {"a": v.tolist(), "b": v[20:90].tolist()})
    path = str(tmp_path / "in")
    for part in ("pos % 3 = 1", "pos % 3 = 0", "pos % 3 = 2"):
        seqs.where(part).coalesce(1).write.mode("append").parquet(path)
    stream = spark.readStream.schema(seqs.schema).option("maxFilesPerTrigger", 1).parquet(path)
    spec = FeatureSpec("haar", 16)
    got = st.drain(st.stream_index(stream, spec), new_path(spark, "t"))
    assert {tuple(r) for r in got.collect()} == {tuple(r) for r in build_point_index(seqs, spec).collect()}
    queries = QuerySet({"q": v[30:62], "r": v[100:120]}, {"q": 40, "r": 0})
    got = st.drain(st.standing_query(stream, queries), new_path(spark, "t")).select("qid", "sid", "off", "d2")
    found = {tuple(r) for r in got.collect()}
    assert found == {tuple(r) for r in match_scan(seqs, queries).collect()} and found


def test_stream_stream_join(spark, tmp_path):
    rows = [(1, "2024-01-01 00:00:00", 7, "view"), (2, "2024-01-01 00:30:00", 7, "purchase"), (3, "2024-01-01 05:00:00", 7, "purchase")]
    e = spark.createDataFrame(rows, "event_id long, ts string, user_id long, event_type string").selectExpr("event_id", "cast(ts as timestamp_ntz) as ts", "user_id", "event_type")
    path = str(tmp_path / "e")
    e.coalesce(1).write.parquet(path)
    stream = spark.readStream.schema(e.schema).parquet(path)
    got = st.drain(st.pairs_within(stream.where("event_type = 'view'"), stream.where("event_type = 'purchase'")), new_path(spark, "t"))
    assert [tuple(r) for r in got.collect()] == [(2, 1)]
    assert st.late_rows(e, "2024-01-01 00:10:00").count() == 1


def test_complete_results_do_not_go_through_the_driver(spark, tmp_path):
    rows = [(i, f"2024-01-01 0{i % 8}:{i % 60:02d}:00", i % 3) for i in range(400)]
    e = spark.createDataFrame(rows, "event_id long, ts string, user_id long").selectExpr("event_id", "cast(ts as timestamp_ntz) as ts", "user_id")
    path = str(tmp_path / "e")
    for k in range(3):
        e.where(f"event_id % 3 = {k}").coalesce(1).write.mode("append").parquet(path)
    stream = spark.readStream.schema(e.schema).option("maxFilesPerTrigger", 1).parquet(path)
    got = st.drain(st.sessions(stream, late="1 day"), new_path(spark, "t"), "complete")
    assert got.inputFiles()
    assert {tuple(r) for r in got.collect()} == {tuple(r) for r in st.sessions(e).collect()}
    assert got.count() == st.sessions(e).count()
