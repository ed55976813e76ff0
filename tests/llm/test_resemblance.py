"""Near copies of the pipeline's stage against brute force over whole shingle sets."""

from __future__ import annotations

import numpy as np
import pytest
from pyspark.sql import functions as F

from undertow.llm import resemblance, shared, simhash


def _sets(text):
    t = (text or "").lower().split()
    return {tuple(t[i : i + 5]) for i in range(max(1, len(t) - 4))} if t else set()


def _components(rows):
    sets = [(i, _sets(t)) for i, t in rows]
    edges = [(i, j) for i, x in sets for j, y in sets if i <= j and (x == y or len(x & y) >= 0.8 * len(x | y))]
    node, root = shared.smallest_reachable(*np.array(edges).T)
    return dict(zip(node.tolist(), root.tolist(), strict=True))


def _rows():
    rng = np.random.default_rng(3)
    words = [f"word{i}" for i in range(3000)]
    rows = [(1000, None), (1001, ""), (1002, " \n"), (1003, "one two"), (1004, "one  TWO"), (1005, "one three")]
    for g in range(60):
        base = rng.choice(words, int(rng.integers(30, 400))).tolist()
        rows.append((10 * g, " ".join(base)))
        for k in range(1, 6):
            copy = list(base)
            for at in rng.choice(len(copy), max(1, int(len(copy) * rng.uniform(0.002, 0.035))), replace=False):
                copy[at] = str(rng.choice(words))
            rows.append((10 * g + k, " ".join(copy)))
    return rows


def _pairs(rows):
    sets = [(i, _sets(t)) for i, t in rows]
    return [(i, j) for i, x in sets for j, y in sets if i < j and x and len(x & y) >= 0.8 * len(x | y)]


@pytest.mark.parametrize("case", ["plain", "small blocks", "long runs"])
def test_near_copies_against_brute_force(spark, monkeypatch, case):
    """Nothing is linked that brute force doesn't link, and nine of ten pairs at 0.8 or more are together."""
    across = resemblance.across
    if case != "plain":
        monkeypatch.setattr(resemblance, "across", lambda m, t, s, least, _: across(m, t, s, least, 3))
        monkeypatch.setattr(simhash, "SMALL", 1)
    if case == "long runs":
        monkeypatch.setattr(simhash, "HELD", 2)
    rows = _rows()
    docs = spark.createDataFrame(rows, "doc_id long, text string").withColumn("row", F.lit(1))
    got = {r["doc_id"]: r["component_id"] for r in simhash.near_copies(docs).collect()}
    roots, pairs = _components(rows), _pairs(rows)
    assert len(got) == len(rows) and all(roots[i] == roots[c] and c <= i for i, c in got.items())
    assert got[1002] == got[1001] == got[1000] and got[1004] == 1003 and got[1005] == 1005
    assert len(pairs) > 200 and sum(got[i] == got[j] for i, j in pairs) >= 0.9 * len(pairs)
    if case == "plain":
        kept = {r["doc_id"] for r in simhash.keep_one(docs).collect()}
        assert kept == {i for i, c in got.items() if i == c}


def test_candidates_hold_all_pairs_within_the_radius(spark):
    rng = np.random.default_rng(6)
    fps = rng.integers(0, 2**64, 40, np.uint64).tolist()
    for f in fps[:40]:
        fps += [f ^ sum(1 << int(i) for i in rng.choice(64, n, replace=False)) for n in (3, 9, 13)]
    signed = np.array(fps, np.uint64).view(np.int64)
    df = spark.createDataFrame([(i, int(f)) for i, f in enumerate(signed)], "cls long, fp long").repartition(3)
    got = simhash.candidates(df, 13, 2, 13).collect()
    away = np.bitwise_count(signed.view(np.uint64)[:, None] ^ signed.view(np.uint64)[None])
    near = {(i, j) for i in range(len(fps)) for j in range(i + 1, len(fps)) if away[i, j] <= 13}
    sparse = [(r["a"], r["b"]) for r in got if not r["dense"]]
    assert len(sparse) == len(set(sparse)) and {(r["a"], r["b"]) for r in got} <= near
    # What dense runs leave out they connect.
    node, root = shared.smallest_reachable(*np.array([(r["a"], r["b"]) for r in got]).T)
    tree = dict(zip(node.tolist(), root.tolist(), strict=True))
    assert all((i, j) in set(sparse) or tree[i] == tree[j] for i, j in near) and any(r["dense"] for r in got)


def test_pairs_of_a_shared_bucket_that_its_least_member_does_not_link():
    """Members 2 and 3 resemble each other and not member 1."""
    import pyarrow as pa

    one, two = np.arange(100, dtype=np.uint64), np.arange(50, 150, dtype=np.uint64)
    three = np.arange(52, 152, dtype=np.uint64)
    table = pa.table({"cls": [1, 2, 3], "root": [1, 2, 3], "set": [s.tobytes() for s in (one, two, three)]})
    a, b = resemblance._cell(table, 0.8)
    assert [*zip(a.tolist(), b.tolist(), strict=True)] == [(2, 3)]


def _crowd(spark, n=400, alike=20):
    """Texts that chance brought within reach of one fingerprint, as it does by the square of their number; the first few
    agree in the other SimHashes too."""
    rng = np.random.default_rng(8)
    fps = [0x0F0F << 20 ^ sum(1 << int(i) for i in rng.choice(64, 3, replace=False)) for _ in range(n)]
    wide = rng.integers(0, 2**64, (n, 3), np.uint64).view(np.int64)
    wide[:alike] = wide[0]
    rows = [(i, i, int(np.uint64(f).view(np.int64)), *map(int, w)) for i, (f, w) in enumerate(zip(fps, wide, strict=True))]
    return spark.createDataFrame(rows, "cls long, rep long, fp long, w0 long, w1 long, w2 long")


def test_unrelated_texts_of_close_fingerprints_are_no_group(spark, monkeypatch):
    searched = []

    def across(members, *_):
        searched.extend(r["cls"] for r in members.collect())
        return spark.createDataFrame([], "a long, b long")

    monkeypatch.setattr(resemblance, "across", across)
    docs = spark.createDataFrame([(i, f"text {i}") for i in range(400)], "doc_id long, text string")
    simhash._links(docs, _crowd(spark), 5, 0.8, simhash.RADIUS, simhash.PARTS).collect()
    assert sorted(searched) == list(range(20))


def test_candidates_dealt_in_rounds_are_those_dealt_at_once(spark):
    classes, wide = _crowd(spark, 60), ["w0", "w1", "w2"]
    once = {tuple(r) for r in simhash.candidates(classes, 13, 2, 15, wide, 49).collect()}
    dealt = simhash.dealt_candidates(classes, 13, 2, 15, wide, 49)
    assert {tuple(r) for r in dealt.collect()} == once and {x for r in once for x in r[:2]} == set(range(20))
    assert simhash.dealt_candidates(classes.limit(0), 13, 2, 15, wide, 49).count() == 0
