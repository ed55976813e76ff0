"""Queries against the same in SQL, on the tables of scale 0.01."""

from __future__ import annotations

import os
import shutil
import subprocess
import sys
from pathlib import Path

import duckdb
import pytest

from undertow.plans import experiments
from undertow.queries import oracle_sql, queries
from undertow.sources.chunks import write_chunks
from undertow.sources.tables import from_arrays

DATA = Path("/root/testdata/sf0.01")
ROOT = Path(__file__).resolve().parent.parent
SOME = [
    "seq_balance", "seq_walk", "seq_periodic", "chunks_walk", "included_windows", "haar_disjoint", "haar_sliding", "dft_disjoint", "box_index_fixed", "ddm_point_match", "ddm_multi_box_match", "sdm_match_remainder",
    "sdm_pt_match", "multi_seq_match_user", "ddm_candidates", "sdm_candidates", "false_dismissals", "selectivity_sweep", "page_access_data", "asof_events", "interval_events", "range_join_boxes", "cube_metrics",
    "frame_functions", "exact_percentiles", "udf_l2", "udtf_sliding", "whole_match_embeddings", "stream_index_parity", "stream_match_parity", "stream_session_parity", "stream_dedup_parity", "stream_static_parity", "stream_pairs_parity", "stream_late_rows", "ddm_small_match", "ddm_greedy_box_match", "ddm_fixed_box_match", "moving_match", "shifted_match", "normalised_match",
    "verify_merge_join", "stored_index_match", "alarm_attribution", "probe_counts", "feature_tightness", "transform_tightness", "box_index_greedy_gaps", "experiment_grid_balance_768", "moments", "histograms", "sql_functions", "udtf_matches",
]


def plain(v):
    if isinstance(v, float):
        return round(v, 6)
    return tuple(map(plain, v)) if isinstance(v, (list, tuple)) else v


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for p in DATA.glob("*.parquet"):
        con.sql(f"create view {p.stem} as select * from '{p}'")
    return con


def same(spark, duck, name, query, sql):
    df = query(spark, str(DATA))
    names = sorted(df.columns)
    got = sorted(repr(plain(tuple(r[c] for c in names))) for r in df.collect())
    rel = duck.sql(sql)
    at = [rel.columns.index(c) for c in names]
    assert sorted(rel.columns) == names
    assert got == sorted(repr(plain(tuple(r[i] for i in at))) for r in rel.fetchall())


@pytest.mark.parametrize("name", SOME)
def test_query_equals_sql(spark, duck, name):
    same(spark, duck, name, queries()[name], oracle_sql()[name])


def test_every_oracle_has_a_query():
    assert set(oracle_sql()) <= set(queries())


def test_entry_without_the_text_subpackage(tmp_path):
    """In a copy without the text operators and their tests the rest imports, lists its queries and runs ``entry``."""
    copy = tmp_path / "copy"
    shutil.copytree(ROOT, copy, ignore=shutil.ignore_patterns(".git", "llm", "__pycache__"))
    code = """
from pyspark.sql import SparkSession
import __spark_entry__ as e
import undertow
assert undertow.__file__.startswith(e.ROOT)
spark = SparkSession.builder.master("local[2]").config("spark.ui.enabled", "false").config("spark.sql.shuffle.partitions", "2").getOrCreate()
assert {"ddm_point_match", "ddm_small_match", "scan_match"} <= set(e.queries()) and set(e.oracle_sql()) <= set(e.queries())
assert not [x for x in e.queries() if x.startswith("op") and x[2:3].isdigit()] and "pipeline" not in e.queries()
assert e.entry(spark).count() > 0
"""
    done = subprocess.run([sys.executable, "-c", code], cwd=copy, env=os.environ | {"PYTHONPATH": str(copy)}, capture_output=True, text=True, timeout=300)
    assert done.returncode == 0, done.stderr[-2000:]


@pytest.mark.parametrize("name", [f"experiment_case_{c}_{w}" for w in ("balance", "walk", "periodic") for c in ("a", "b", "c", "c_dft")])
def test_experiments_ask_for_every_selectivity(spark, monkeypatch, name):
    asked = []

    def settings(seqs, lengths, shares, js):
        asked.append((lengths, shares, js))
        raise InterruptedError

    monkeypatch.setattr(experiments, "write_chunks", lambda seqs: seqs)
    monkeypatch.setattr(experiments, "indexes", lambda *_: (None,) * 5)
    monkeypatch.setattr(experiments, "settings", settings)
    with pytest.raises(InterruptedError):
        queries()[name](spark, str(DATA))
    assert asked == [((512, 768, 1024), (1e-5, 1e-4, 1e-3, 1e-2, 1e-1), tuple(range(10)))]


def test_settings_of_one_slice_stay(spark):
    seqs = write_chunks(from_arrays(spark, {"a": [i * i % 101 for i in range(131)]}))
    sets = experiments.settings(seqs, (32,), (0.001, 0.01, 0.1), (0, 3))
    assert list(sets) == [(32, 0.01), (32, 0.1)]
    assert set(sets[32, 0.01].eps2.values()) == {0} and min(sets[32, 0.1].eps2.values()) > 0
