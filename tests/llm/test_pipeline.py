from __future__ import annotations

import numpy as np
from pyspark.sql import functions as F

import corpus_pipeline as pipeline


def test_stages_on_planted_cases(spark, tmp_path):
    rng = np.random.default_rng(1)
    vocabulary = [f"word{i}" for i in range(2000)]
    make = lambda n: " ".join(rng.choice(vocabulary, n))
    texts = [make(int(rng.integers(40, 200))) for _ in range(500)]
    for i in range(0, 500, 5):
        texts[i] += " vile"
    passage = make(60)
    texts[11] += "\n" + passage
    texts[12] = passage + "\n" + texts[12]
    texts[21] = texts[22] = texts[23]
    texts[31] = texts[32] + " coda"
    rows = [(i, t, "en", f"s{i % 3}", len(t)) for i, t in enumerate(texts)] + [(900, None, None, None, None), (901, "", "en", None, 0)]
    spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long").write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(i, int(i % 5 == 0)) for i in range(500)], "doc_id long, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    docs, kept = spark.read.parquet(f"{tmp_path}/documents.parquet"), {}
    for name, stage in pipeline.STAGES:
        stage(spark, docs, str(tmp_path)).write.parquet(f"{tmp_path}/{name}")
        docs = spark.read.parquet(f"{tmp_path}/{name}")
        kept[name] = docs
        if name != "packing":
            assert docs.columns == list(pipeline.COLUMNS)
    ids = {name: {r[0] for r in df.select("doc_id").collect()} for name, df in kept.items()}
    toxic = {i for i in range(0, 500, 5)}
    assert len(ids["toxicity"] & toxic) < 10 and len({i for i in range(500)} - toxic - ids["toxicity"]) < 5
    lines = {r["doc_id"]: r["text"] for r in kept["line_dedup"].collect()}
    assert passage in lines[11] and passage not in lines[12] and ids["line_dedup"] == ids["toxicity"]
    # 22 and 23 lost their only line, so of the empty texts one stays.
    assert lines[21] and lines[22] == lines[23] == ""
    assert 21 in ids["near_dedup"] and len({22, 23, 900, 901} & ids["near_dedup"]) == 1
    clean = [i for i in range(100, 500) if i in ids["line_dedup"]]
    assert set(clean) <= ids["near_dedup"]
    # 32 is 31 and one word more.
    assert (31 in ids["near_dedup"]) != (32 in ids["near_dedup"]) or not {31, 32} <= ids["line_dedup"]
    words = lambda df: {r[0]: r[1] for r in df.groupBy("doc_id").agg(F.sum(F.size(F.split(F.trim("text"), r"\s+")))).collect()}
    before, after = words(kept["near_dedup"]), words(kept["mixing"])
    assert all(n <= 2 * before[d] for d, n in after.items())
    assert ids["packing"] == ids["mixing"]
