from __future__ import annotations

import numpy as np
import pytest
from pyspark.sql import functions as F

from undertow.functions.features import FeatureSpec
from undertow.operators import index as ix
from undertow.operators import match as mt
from undertow.operators.joins import asof_join, range_join
from undertow.plans import metrics
from undertow.sources.chunks import chunks, lengths, open_chunks, write_chunks
from undertow.sources.tables import from_arrays

W, SPEC, WIDE = 16, FeatureSpec("haar", 16), FeatureSpec("haar", 32)


def brute(arrays, queries):
    out = set()
    for qid, q in queries.values.items():
        for sid, v in arrays.items():
            v = np.array(v)
            for off in range(len(v) - len(q) + 1):
                d2 = int(((v[off : off + len(q)] - q) ** 2).sum())
                if d2 <= queries.eps2[qid]:
                    out.add((qid, sid, off + 1, d2))
    return out


def rows(df):
    got = [(r["qid"], r["sid"], r["off"], r["d2"]) for r in df.collect()]
    assert len(got) == len(set(got))
    return set(got)


@pytest.fixture(scope="module")
def case(spark):
    rng = np.random.default_rng(7)
    long = np.cumsum(rng.integers(-9, 10, 9000))
    long[7000:7100] = long[1000:1100]
    arrays = {"long": long.tolist(), "exact": long[50:98].tolist(), "short": [1, 2, 3], "flat": [5] * 120, "tail": long[200:261].tolist()}
    queries = mt.QuerySet({"a": long[4060:4108], "b": long[1000:1050], "c": np.full(40, 5), "d": np.array(arrays["tail"][-33:])}, {"a": 900, "b": 0, "c": 0, "d": 25})
    return arrays, from_arrays(spark, arrays).cache(), queries, brute(arrays, queries)


def test_all_methods_find_what_brute_force_finds(case):
    arrays, seqs, queries, expect = case
    assert ("b", "long", 7001, 0) in expect and ("c", "flat", 81, 0) in expect
    assert ("d", "tail", 29, 0) in expect  # ends at the last entry, in the tail that the index drops
    assert rows(mt.match_scan(seqs, queries)) == expect
    for kind in ("haar", "dft", "dft_sym"):
        spec, wide = FeatureSpec(kind, W), FeatureSpec(kind, 32)
        index = ix.build_point_index(seqs, spec).cache()
        assert rows(mt.match_ddm(seqs, index, queries, spec)) == expect
        assert rows(mt.match_ddm(seqs, index, queries, spec, 3, early=True)) == expect
        for boxing in ({"fixed": 20}, {"eps_hat": 0.1}):
            assert rows(mt.match_sdm(seqs, ix.build_box_index(seqs, wide, **boxing), queries, wide)) == expect
        assert rows(mt.match_sdm(seqs, ix.build_sliding_point_index(seqs, wide), queries, wide, "points")) == expect


def test_a_store_gives_the_same_and_reads_chunks_with_candidates_only(case, spark, tmp_path):
    arrays, seqs, queries, expect = case
    store = write_chunks(seqs, str(tmp_path / "store"), halo=100)
    assert store == open_chunks(spark, str(tmp_path / "store")) or store.halo == 100
    assert {tuple(r) for r in store.entries.collect()} == {(s, i + 1, v) for s, a in arrays.items() for i, v in enumerate(a)}
    assert {tuple(r) for r in store.lengths.collect()} == {(s, len(a)) for s, a in arrays.items()}
    assert store.most == max(abs(v) for a in arrays.values() for v in a)
    assert rows(mt.match_scan(store, queries)) == expect
    for kind in ("haar", "dft"):
        spec, wide = FeatureSpec(kind, W), FeatureSpec(kind, 32)
        index = ix.build_point_index(store, spec).cache()
        assert {tuple(r) for r in index.collect()} == {tuple(r) for r in ix.build_point_index(seqs, spec).collect()}
        for boxes in (None, 2, ("greedy", 0.25), ("points", 7)):
            assert rows(mt.match_ddm(store, index, queries, spec, boxes)) == expect
        assert rows(mt.match_sdm(store, ix.build_box_index(store, wide, fixed=20), queries, wide)) == expect
    cands = spark.createDataFrame([("b", "long", 7001)], "qid string, sid string, off bigint")
    for join in (None, "merge", "shuffle_hash", "broadcast"):
        assert rows(mt.verify(cands, store, queries, join=join)) == {("b", "long", 7001, 0)}
    plan = spark._jvm.PythonSQLUtils.explainString(mt.verify(cands, store, queries)._jdf.queryExecution(), "formatted")
    scans = [x for x in plan.split("\n\n") if "PushedFilters" in x and "store/chunks" in x]
    assert scans and all("chunk_no" in x.split("PushedFilters")[1] and "(sid" in x.split("PushedFilters")[1] for x in scans)
    # A longer halo than was written is made from the entries again.
    longer = mt.QuerySet({"x": np.array(arrays["long"][100:300])}, {"x": 0})
    assert ("x", "long", 101, 0) in rows(mt.match_scan(store, longer))


def test_query_sets_in_parts(case):
    _, seqs, queries, expect = case
    parts = list(queries.parts(60))
    assert [len(p.values) for p in parts] == [1, 1, 1, 1] and [len(p.values) for p in queries.parts(100)] == [2, 2]
    assert set().union(*[rows(mt.match_scan(seqs, p)) for p in parts]) == expect


def test_exact_pieces_lie_between_matches_and_points(case):
    _, seqs, queries, expect = case
    pieces = {(r["qid"], r["sid"], r["off"]) for r in mt.exact_pieces(seqs, queries, 16).collect()}
    spec = FeatureSpec("haar", 16)
    points = {tuple(r) for r in mt.distinct_candidates(mt.sdm_candidates(seqs, ix.build_sliding_point_index(seqs, spec), queries, spec, "points")).collect()}
    assert {x[:3] for x in expect} <= pieces <= points


def test_tolerances_beyond_the_top_ranks(case, monkeypatch):
    from undertow.plans import calibrate

    arrays, seqs, queries, _ = case
    one = mt.QuerySet({q: v[:30] for q, v in queries.values.items()}, queries.eps2)
    expect = [x.eps2 for x in calibrate.exact_eps2_many(seqs, one, [0.001, 0.05, 0.5])]
    monkeypatch.setattr(calibrate, "TOP", 0)
    assert [x.eps2 for x in calibrate.exact_eps2_many(seqs, one, [0.001, 0.05, 0.5])] == expect
    d = np.sort([int(((np.array(a[i : i + 30]) - one.values["a"]) ** 2).sum()) for a in arrays.values() for i in range(len(a) - 29)])
    assert expect[1]["a"] == d[calibrate.rank_of(0.05, len(d)) - 1]


def test_tuned_boxes_hold_the_wanted_number(case):
    from undertow.operators.boxes import tune_eps_hat

    _, seqs, _, _ = case
    eps = tune_eps_hat(seqs, WIDE, 12)
    boxes = ix.build_box_index(seqs, WIDE, eps_hat=eps).agg(F.avg(F.col("end_off") - F.col("start_off") + 1)).first()[0]
    assert 8 < boxes < 18


def test_box_probes_give_the_point_probes_candidates(case):
    _, seqs, queries, _ = case
    index = ix.build_point_index(seqs, SPEC).cache()
    a = {tuple(r) for r in mt.ddm_candidates(seqs, index, queries, SPEC).collect()}
    for boxes in (1, 2, 8, ("greedy", 0.25), ("points", 5)):
        assert {tuple(r) for r in mt.ddm_candidates(seqs, index, queries, SPEC, boxes).collect()} == a


def test_counting_windows_by_offset_loses_no_match(case):
    _, seqs, queries, expect = case
    index = ix.build_point_index(seqs, SPEC).cache()
    fewer = mt.ddm_candidates(seqs, index, queries, SPEC, per_offset_p=True)
    assert rows(mt.verify(fewer, seqs, queries)) == expect
    assert fewer.count() <= mt.ddm_candidates(seqs, index, queries, SPEC).count()


def test_points_filter_more_than_boxes(case):
    _, seqs, queries, expect = case
    points = mt.distinct_candidates(mt.sdm_candidates(seqs, ix.build_sliding_point_index(seqs, WIDE), queries, WIDE, "points"))
    boxes = mt.distinct_candidates(mt.sdm_candidates(seqs, ix.build_box_index(seqs, WIDE, fixed=20), queries, WIDE))
    assert points.exceptAll(boxes).isEmpty()
    alarms = metrics.false_alarms(boxes, mt.match_scan(seqs, queries)).count()
    assert alarms == boxes.count() - len(expect)
    assert metrics.false_dismissals(points, mt.match_scan(seqs, queries)).isEmpty()


def test_one_box_against_its_points():
    """Fourteen points in one box: storing the box makes all of them candidates, storing points none or two."""
    points = np.array([[0, 0], [1, 2], [2, 4], [3, 5], [4, 6], [5, 6], [6, 6], [7, 7], [8, 7], [9, 9], [10, 9], [11, 10], [12, 10], [12, 12]], float)
    near = lambda q, r: [i + 1 for i, p in enumerate(points) if ((p - q) ** 2).sum() <= r * r]
    gap = lambda q: np.maximum(0, np.maximum(points.min(0) - q, q - points.max(0)))
    for q, r, expect in (((0.0, 12.0), 2.5, []), ((7.5, 6.0), 1.2, [8, 9])):
        assert (gap(np.array(q)) ** 2).sum() <= r * r
        assert near(np.array(q), r) == expect


def test_layouts_hold_the_same_rows(case):
    _, seqs, _, _ = case
    index = ix.build_point_index(seqs, SPEC).cache()
    for layout in ("str", "zorder", "grid"):
        assert index.exceptAll(ix.cluster_index(index, SPEC, layout, 3)).isEmpty()
    tree = ix.pack_nodes(index, SPEC, 512).collect()
    leaves = [r for r in tree if r["level"] == 0]
    assert sum(r["entries"] for r in leaves) == index.count()
    top = [r for r in tree if r["level"] == max(r["level"] for r in tree)]
    assert len(top) == 1 and top[0]["lo0"] == index.agg(F.min("f0")).first()[0]


def test_chunks_and_halo(case):
    arrays, seqs, _, _ = case
    for halo in (0, 47, 5000):
        got = {(r["sid"], r["chunk_no"]): r for r in chunks(seqs, halo, 4096).collect()}
        for sid, v in arrays.items():
            for c in range(-(-len(v) // 4096)):
                r = got[sid, c]
                assert r["values"] == v[c * 4096 : (c + 1) * 4096 + halo] and r["own"] == min(4096, len(v) - c * 4096)
    assert {r["sid"]: r["n"] for r in lengths(seqs).collect()} == {k: len(v) for k, v in arrays.items()}


def test_append_windows(case):
    _, seqs, _, _ = case
    whole = ix.build_point_index(seqs, SPEC)
    part = ix.build_point_index(seqs.where("pos <= 4000"), SPEC)
    assert {tuple(r) for r in ix.append_windows(part, seqs, SPEC, 4001).collect()} == {tuple(r) for r in whole.collect()}
    with pytest.raises(ValueError):
        ix.append_windows(part, seqs, SPEC, 4000)


def test_topk_and_selectivity(case):
    _, seqs, queries, _ = case
    q = mt.QuerySet({"a": queries.values["a"]}, {"a": 0})
    near = [(r["sid"], r["off"], r["d2"]) for r in mt.topk_scan(seqs, q, 5).orderBy("rank").collect()]
    every = sorted((d, s, o) for _, s, o, d in brute(case[0], mt.QuerySet(q.values, {"a": 10**12})))
    assert near == [(s, o, d) for d, s, o in every[:5]]


def test_joins(spark):
    left = spark.createDataFrame([(1, 10, "a"), (1, 5, "b"), (2, 1, "c")], "k int, t int, id string")
    right = spark.createDataFrame([(1, 5, 100), (1, 10, 7), (1, 10, 9), (1, 11, 0)], "k int, t int, v int")
    assert {(r["id"], r["v"]) for r in asof_join(left, right, "k", "t", "v", "id").collect()} == {("a", 9), ("b", 100), ("c", None)}
    pts = spark.range(0, 50).selectExpr("id as p")
    ranges = spark.createDataFrame([(3, 8), (8, 30), (49, 60)], "lo long, hi long")
    got = {(r["p"], r["lo"]) for r in range_join(pts, ranges, "p", "lo", "hi", 7, []).collect()}
    assert got == {(p, lo) for lo, hi in ((3, 8), (8, 30), (49, 60)) for p in range(50) if lo <= p <= hi}


def test_nulls_are_refused(spark, tmp_path):
    from undertow.sources.tables import read_sequence

    (tmp_path / "a.csv").write_text("s,1,5\ns,2,\n")
    with pytest.raises(Exception, match="entry is null"):
        read_sequence(spark, "csv", str(tmp_path / "a.csv")).agg(F.sum("iv")).collect()
    (tmp_path / "b.txt").write_text("s,1,5\ns,2,6\n")
    assert read_sequence(spark, "text", str(tmp_path / "b.txt")).count() == 2


def test_sliding_products_are_exact():
    rng = np.random.default_rng(5)
    for most in (50, 10**4, 10**7):  # the last is beyond the bound and goes without a transform
        x, q = rng.integers(-most, most, 5119), rng.integers(-most, most, 1024)
        assert (mt.sliding_products(x, q, 4096) == np.correlate(x, q)).all()


def test_all_slices_of_a_chunk_are_verified_at_once(spark):
    """Many candidates of a chunk take one transform, and few are summed one by one: the same distances."""
    v = np.cumsum(np.random.default_rng(9).integers(-9, 10, 6000))
    store = write_chunks(from_arrays(spark, {"s": v.tolist()}))
    queries = mt.QuerySet({"q": v[100:200]}, {"q": 10**6})
    expect = brute({"s": v.tolist()}, queries)
    cands = spark.range(1, 5902).selectExpr("'q' as qid", "'s' as sid", "id as off")
    assert len(expect) > 100 and rows(mt.verify(cands, store, queries)) == expect


@pytest.mark.parametrize("given", [[1, 2, 2, 3], [2, 3], [1, 2, 4], [1, 1, 3]])
def test_gaps_and_repeats_are_refused(spark, given):
    seqs = spark.createDataFrame([("s", p, 0) for p in given], "sid string, pos bigint, iv bigint")
    with pytest.raises(Exception, match="without gaps or repeats"):
        chunks(seqs).collect()


def test_tolerances_of_whole_numbers_take_no_scan_for_the_ends(case, monkeypatch):
    """The first ranges grow by a ratio up to the largest distance there can be; two scans settle these ranks."""
    from undertow.plans import calibrate

    arrays, seqs, queries, _ = case
    one = mt.QuerySet({q: v[:30] for q, v in queries.values.items()}, queries.eps2)
    monkeypatch.setattr(calibrate, "TOP", 0)
    monkeypatch.setattr(calibrate, "MOST_HELD", 500)
    passes = []
    made = calibrate._edges
    monkeypatch.setattr(calibrate, "_edges", lambda lo, hi, whole: passes.append((lo, hi)) or made(lo, hi, whole))
    got = calibrate.exact_eps2_many(seqs, one, [0.01, 0.1])
    assert set(passes) == {(0, calibrate.MOST_WHOLE)}
    for q, v in one.values.items():
        d = np.sort([int(((np.array(a[i : i + 30]) - v) ** 2).sum()) for a in arrays.values() for i in range(len(a) - 29)])
        assert [x.eps2[q] for x in got] == [d[calibrate.rank_of(s, len(d)) - 1] for s in (0.01, 0.1)]


@pytest.mark.parametrize("kind", ["haar", "dft"])
def test_costs_by_blocks_are_those_of_the_candidates(case, kind):
    from undertow.plans import counting

    arrays, seqs, queries, _ = case
    wide = mt.QuerySet({f"{q}@{e}": v for q, v in queries.values.items() for e in (1, 40)}, {f"{q}@{e}": queries.eps2[q] * e + 400 * e for q in queries.values for e in (1, 40)})
    ddm, sdm = FeatureSpec(kind, W), FeatureSpec(kind, 16)
    point, boxes = ix.build_point_index(seqs, ddm).cache(), ix.build_box_index(seqs, sdm, fixed=300).cache()
    for method, index, spec, cands in (("ddm", point, ddm, mt.ddm_candidates(seqs, point, wide, ddm)), ("sdm", boxes, sdm, mt.sdm_candidates(seqs, boxes, wide, sdm))):
        got = {tuple(r) for r in counting.block_costs(seqs, index, wide, spec, method, 1024).collect()}  # slices, pages and boxes lie across blocks
        expect = metrics.candidate_counts(cands, wide).join(metrics.data_pages(cands, wide), "qid")
        assert got == {tuple(r) for r in expect.collect()} and len(got) > 4


@pytest.mark.parametrize("kind", ["haar", "dft"])
def test_index_pages_are_counted_without_pairing_rows(case, kind):
    """Each node against each probe window by hand; the plan joins no probes to nodes."""
    arrays, seqs, queries, _ = case
    wide = mt.QuerySet({f"{q}@{e}": v for q, v in queries.values.items() for e in (1, 40)}, {f"{q}@{e}": queries.eps2[q] * e + 400 * e for q in queries.values for e in (1, 40)})
    spec = FeatureSpec(kind, W)
    tree = ix.pack_nodes(ix.build_point_index(seqs, spec), spec, 512)
    pages = metrics.index_pages(tree.select("level", "node", *[f"{s}{i}" for s in ("lo", "hi") for i in range(spec.size)]), spec, wide, "ddm")
    reached = {q: set() for q in wide.values}
    windows = mt._probe_rows(spec, wide, "ddm", 0.0)
    for n in tree.collect():
        for q, _, _, factor, limit, x in windows:
            gaps = [max(n[f"lo{i}"] - v, v - n[f"hi{i}"], 0) for i, v in enumerate(x.tolist())]
            if factor * sum(w * g * g for w, g in zip(spec.weights(), gaps, strict=True)) <= limit:
                reached[q].add((n["level"], n["node"]))
    assert {tuple(r) for r in pages.collect()} == {(q, len(v)) for q, v in reached.items() if v}
    assert "NestedLoop" not in pages._jdf.queryExecution().executedPlan().toString()


@pytest.mark.parametrize("kind", ["haar", "dft"])
def test_matches_by_blocks_are_those_of_the_scan(case, kind):
    from undertow.operators.blocks import match_blocks

    arrays, seqs, queries, _ = case
    store = write_chunks(seqs)
    wide = mt.QuerySet({f"{q}@{e}": v for q, v in queries.values.items() for e in (1, 40)}, {f"{q}@{e}": queries.eps2[q] * e + 400 * e for q in queries.values for e in (1, 40)})
    spec = FeatureSpec(kind, W)
    point, box = ix.build_point_index(store, spec), ix.build_box_index(store, spec, fixed=100)
    expect = brute(arrays, wide)
    assert rows(match_blocks(store, point, wide, spec, "ddm")) == expect and len(expect) > 4
    assert rows(match_blocks(store, point, wide, spec, "ddm", 2)) == expect
    assert rows(match_blocks(store, box, wide, spec, "sdm")) == expect
