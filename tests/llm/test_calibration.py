"""Which labelled rows calibrate the toxicity thresholds, and which cuts they give."""

from __future__ import annotations

import zlib

import numpy as np

from undertow.llm import toxicity


def _tables(spark, n, seed=8):
    rng = np.random.default_rng(seed)
    vocabulary = [f"w{i}" for i in range(200)]
    rows = []
    for i in range(n):
        t = rng.choice(vocabulary, rng.integers(5, 40)).tolist() + ["vile"] * (i % 4 == 0)
        rows.append((i, " ".join(t), "en" if i % 10 else "xx"))
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    return docs, spark.createDataFrame([(i, int(i % 4 == 0)) for i in range(n)], "doc_id long, toxic int")


def _free(n):
    return sum(zlib.crc32(str(i).encode()) % 5 != 0 for i in range(n))


def test_all_rows_outside_the_sample_calibrate(spark, monkeypatch):
    seen = []
    calibrate = toxicity.calibrate
    monkeypatch.setattr(toxicity, "calibrate", lambda model, counts: (seen.append(counts), calibrate(model, counts)))
    model = toxicity.fit(*_tables(spark, 1500), most_rows=150)
    assert seen[0].total() == _free(1500) - 150
    # Some 50 rows of either kind are "xx"; a fifth of the sample has about 3 in all.
    assert set(model.by_language) == {"en", "xx"}


def test_small_samples_calibrate_by_cross_fitting(spark, monkeypatch):
    seen = []
    monkeypatch.setattr(toxicity, "calibrate", lambda model, counts: seen.append(counts))
    toxicity.fit(*_tables(spark, 200))
    assert seen[0].total() == _free(200)


def test_the_driver_gives_back_what_fitting_took(spark, monkeypatch):
    steps = []
    train, calibrate, release = toxicity.train, toxicity.calibrate, toxicity.release
    monkeypatch.setattr(toxicity, "train", lambda *a: (steps.append("train"), train(*a))[1])
    monkeypatch.setattr(toxicity, "release", lambda: (steps.append("release"), release())[1])
    monkeypatch.setattr(toxicity, "calibrate", lambda *a: (steps.append("calibrate"), calibrate(*a))[1])
    toxicity.fit(*_tables(spark, 200))
    assert steps == ["train", "release", *["train"] * toxicity.FOLDS, "release", "calibrate"]


def test_cut_stays_in_reach_when_a_clean_text_ranks_first():
    """58 clean and 8 toxic texts, as in the tables of scale 0.01: no share of 0.5 % of 58 texts is a whole text."""
    logits = np.concatenate([[5.0], np.linspace(2, 4, 8), np.linspace(-6, 1, 57)])
    labels = np.array([0] + [1] * 8 + [0] * 57)
    counts = toxicity.Counter((None, int(y), int(c)) for y, c in zip(labels, toxicity._cells(logits), strict=True))
    cut = toxicity.best_threshold(*toxicity._ranked(counts))
    assert 1 < cut < 2

    model = toxicity.train([], np.zeros(0))
    toxicity.calibrate(model, counts)
    assert (logits[labels == 1] >= model.shift).all()


def test_cut_keeps_to_the_share_where_texts_are_many():
    logits = np.concatenate([np.linspace(0, 10, 100_000), np.linspace(0, 10, 1000)])
    labels = np.repeat([0, 1], [100_000, 1000])
    counts = toxicity.Counter((None, int(y), int(c)) for y, c in zip(labels, toxicity._cells(logits), strict=True))
    cut = toxicity.best_threshold(*toxicity._ranked(counts))
    assert (logits[labels == 0] >= cut).mean() < 0.006


def test_overall_cut_never_passes_the_top_score():
    counts = toxicity.Counter({(None, 0, -200): 90, (None, 1, -150): 10})
    model = toxicity.train([], np.zeros(0))
    toxicity.calibrate(model, counts)
    assert model.shift <= -150 / toxicity.CELLS
