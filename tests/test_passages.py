"""Whole benchmark passages of any length, against SQL and against passages planted by hand."""

from __future__ import annotations

import duckdb
import numpy as np

from undertow.queries import oracle_sql, queries

NAME = "benchmark_passage_match"


def _both(spark, folder):
    got = {tuple(r) for r in queries()[NAME](spark, folder).select("qid", "sid", "off").collect()}
    con = duckdb.connect()
    for t in ("documents", "benchmark"):
        con.sql(f"create view {t} as select * from '{folder}/{t}.parquet{'' if 'testdata' in folder else '/*.parquet'}'")
    return got, set(con.sql(oracle_sql()[NAME]).fetchall())


def test_given_tables(spark, tables):
    got, want = _both(spark, tables())
    assert got == want and want
    short = spark.read.parquet(f"{tables()}/benchmark.parquet").where("size(split(text, '\\\\s+')) < 32")
    assert {str(r[0]) for r in short.select("item_id").collect()} & {q for q, _, _ in got}


def test_lengths_and_later_parts(spark, tmp_path):
    rng = np.random.default_rng(4)
    make = lambda n: ["a" * int(k) for k in rng.integers(1, 12, n)]
    passages = {n: make(n) for n in (1, 3, 14, 15, 20, 30, 31, 32, 33, 40, 70)}
    rows = [(n, " ".join([*make(57), *p, *make(90)])) for n, p in passages.items()]
    # The first 32 words of a passage of 70, and another end.
    rows.append((500, " ".join([*make(10), *passages[70][:32], *make(50)])))
    docs = [(i, t, "en", "s", len(t or "")) for i, t in [*rows, (501, ""), (502, None)]]
    spark.createDataFrame(docs, "doc_id long, text string, lang string, source string, n_chars long").write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([*((n, " ".join(p)) for n, p in passages.items()), (90, None)], "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    got, want = _both(spark, str(tmp_path))
    assert got == want
    assert {(str(n), str(n), 58) for n in passages} <= got
    assert not any(q == "70" and s == "500" for q, s, _ in got)
