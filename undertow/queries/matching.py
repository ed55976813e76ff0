"""Queries on sequences, indexes, matching and measures."""

from __future__ import annotations

from collections.abc import Callable
from functools import partial

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from undertow.functions import bounds, columns
from undertow.functions.features import FeatureSpec
from undertow.operators import index as ix
from undertow.operators import match as mt
from undertow.plans import experiments, metrics
from undertow.plans.calibrate import draw_queries, exact_eps2, exact_eps2_many
from undertow.queries import sql
from undertow.session import materialise, new_path
from undertow.sources.chunks import Store, chunks, lengths, open_chunks, write_chunks
from undertow.sources.sequences import WORKLOADS, word_lengths
from undertow.sources.tables import open_index, read_table, write_index

#: The ten queries of a setting.
JS = tuple(range(10))
SMALL = FeatureSpec("haar", 16)
PAPER = FeatureSpec("haar", 256)
WIDE = FeatureSpec("haar", 512)
Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}


def add(name: str, query: Query, oracle: str | None = None) -> None:
    QUERIES[name] = query
    if oracle is not None:
        SQL[name] = oracle


def _seq(name: str) -> Query:
    return lambda spark, sf: WORKLOADS[name](spark, sf)


def _set(spark: SparkSession, sf: str, seq: str, length: int, share: float | None, js: tuple[int, ...] = JS) -> tuple[Store, mt.QuerySet]:
    seqs = write_chunks(WORKLOADS[seq](spark, sf))
    queries = draw_queries(seqs, length, js)
    if share is not None:
        return seqs, exact_eps2(seqs, queries, share)
    return seqs, queries


# Sequences and windows

for key, name in {"seq_balance": "balance", "seq_walk": "walk", "seq_periodic": "periodic", "seq_noise": "noise", "seq_doc_words": "words"}.items():
    add(key, _seq(name), f"select sid, pos, iv from ({sql.SEQUENCES[name]})")
for key, name in {"seq_by_supplier": "supplier", "seq_by_user": "user", "seq_by_type": "type"}.items():
    add(key, lambda spark, sf, name=name: WORKLOADS[name](spark, sf).groupBy("sid").agg(F.count("*").alias("n"), F.sum("iv").alias("total"), F.sum(F.col("iv") * F.col("pos")).alias("weighed")), f"select sid, count(*) as n, cast(sum(iv) as bigint) as total, cast(sum(iv * pos) as bigint) as weighed from ({sql.SEQUENCES[name]}) group by sid")


def chunks_walk(spark: SparkSession, sf: str) -> DataFrame:
    total = F.aggregate("values", F.lit(0).cast("bigint"), lambda s, x: s + x)
    return chunks(WORKLOADS["walk"](spark, sf)).select("sid", "chunk_no", "start_pos", F.size("values").cast("bigint").alias("n"), total.alias("total"))


add("chunks_walk", chunks_walk, f"select sid, (pos - 1) // 4096 as chunk_no, min(pos) as start_pos, count(*) as n, cast(sum(iv) as bigint) as total from ({sql.SEQUENCES['walk']}) group by sid, (pos - 1) // 4096")


def disjoint_windows(spark: SparkSession, sf: str) -> DataFrame:
    wid = F.floor((F.col("pos") - 1) / 256)
    return WORKLOADS["balance"](spark, sf).groupBy("sid", wid.alias("wid")).agg(F.min("pos").alias("start"), F.sum("iv").alias("total"), F.count("*").alias("n")).where("n = 256").drop("n")


add("disjoint_windows", disjoint_windows, f"select sid, (pos - 1) // 256 as wid, min(pos) as start, cast(sum(iv) as bigint) as total from ({sql.SEQUENCES['balance']}) group by sid, (pos - 1) // 256 having count(*) = 256")
add("window_tail_drop", lambda spark, sf: lengths(WORKLOADS["words"](spark, sf)).select("sid", F.pmod("n", F.lit(64)).alias("dropped")), f"select sid, count(*) % 64 as dropped from ({sql.SEQUENCES['words']}) group by sid")
add("sliding_window_count", lambda spark, sf: lengths(WORKLOADS["words"](spark, sf)).select("sid", F.greatest(F.col("n") - 63, F.lit(0)).alias("windows")), f"select sid, greatest(count(*) - 63, 0) as windows from ({sql.SEQUENCES['words']}) group by sid")


def included(spark: SparkSession, sf: str) -> DataFrame:
    seqs = WORKLOADS["balance"](spark, sf)
    n = F.count("*").over(Window.partitionBy("sid"))
    off = seqs.withColumn("n", n).where(F.col("pos") + 767 <= F.col("n")).select(F.col("pos").alias("off"))
    parts = bounds.decompose(F.col("off"), 768, 256)
    return off.select("off", bounds.included_windows(F.col("off"), 768, 256).alias("windows"), parts["head"].alias("head"), parts["tail"].alias("tail"), F.lit(bounds.min_included(768, 256)).cast("bigint").alias("least"))


add("included_windows", included, f"""with e as ({sql.SEQUENCES['balance']}), o as (select pos as off from e where pos + 767 <= (select count(*) from e)),
c as (select off, (select count(*) from range(0, 100000) r(k) where k * 256 + 1 >= off and k * 256 + 256 <= off + 767) as windows from (select off from o where off <= 256)),
m as (select o.off, c.windows, (256 - (o.off - 1) % 256) % 256 as head from o join c on c.off = (o.off - 1) % 256 + 1)
select off, windows, head, 768 - head - windows * 256 as tail, cast(2 as bigint) as least from m""")


def _point_index(seq: str, spec: FeatureSpec) -> Query:
    return lambda spark, sf: ix.build_point_index(WORKLOADS[seq](spark, sf), spec)


def _sliding_index(seq: str, spec: FeatureSpec) -> Query:
    return lambda spark, sf: ix.build_sliding_point_index(WORKLOADS[seq](spark, sf), spec)


add("haar_disjoint", _point_index("balance", PAPER), f"with e as ({sql.SEQUENCES['balance']}), {sql.disjoint(PAPER)} select * from p")
add("haar_sliding", _sliding_index("periodic", PAPER), f"with e as ({sql.SEQUENCES['periodic']}), {sql.sliding(PAPER, 'e', 'z')} select * from z")
add("point_index", lambda spark, sf: ix.cluster_index(ix.build_point_index(WORKLOADS["walk"](spark, sf), PAPER), PAPER), f"with e as ({sql.SEQUENCES['walk']}), {sql.disjoint(PAPER)} select * from p")
add("point_index_zorder", lambda spark, sf: ix.cluster_index(ix.build_point_index(WORKLOADS["walk"](spark, sf), PAPER), PAPER, "zorder"), SQL["point_index"])
add("point_index_grid", lambda spark, sf: ix.cluster_index(ix.build_point_index(WORKLOADS["walk"](spark, sf), PAPER), PAPER, "grid"), SQL["point_index"])
add("sliding_point_index", _sliding_index("periodic", WIDE), f"with e as ({sql.SEQUENCES['periodic']}), {sql.sliding(WIDE, 'e', 'z')} select * from z")
add("box_index_fixed", lambda spark, sf: ix.build_box_index(WORKLOADS["periodic"](spark, sf), WIDE, fixed=256), f"with e as ({sql.SEQUENCES['periodic']}), {sql.boxes(WIDE, 256)} select * from b")
add("box_index_greedy", lambda spark, sf: ix.build_box_index(WORKLOADS["periodic"](spark, sf), WIDE, eps_hat=0.25))


def dft_disjoint(spark: SparkSession, sf: str) -> DataFrame:
    spec = FeatureSpec("dft", 256)
    rows = ix.build_point_index(WORKLOADS["periodic"](spark, sf), spec)
    return rows.select("sid", "dw_off", *[F.round(n, 3).alias(n) for n in spec.names])


_terms = ["cos(0)", "cos(2*pi()*r/256)", "-sin(2*pi()*r/256)", "cos(4*pi()*r/256)", "-sin(4*pi()*r/256)", "cos(6*pi()*r/256)"]
add("dft_disjoint", dft_disjoint, f"select sid, min(pos) as dw_off, {', '.join(f'round(sum(iv * {t}) / 16, 3) as f{i}' for i, t in enumerate(_terms))} from (select *, (pos - 1) % 256 as r from ({sql.SEQUENCES['periodic']})) group by sid, (pos - 1) // 256 having count(*) = 256")


# Bounds: pairs that violate them, none expected

_EMPTY_PAIRS = "select cast(0 as bigint) as a, cast(0 as bigint) as b where false"


def _window_pairs(spark: SparkSession, sf: str, w: int) -> DataFrame:
    """Pairs of disjoint windows of one sequence, each with the two that follow its double."""
    parts = chunks(WORKLOADS["balance"](spark, sf), 0, w).where(F.size("values") == w).select("chunk_no", "values")
    other = parts.select(F.col("chunk_no").alias("b"), F.col("values").alias("y"))
    partner = F.explode(F.array(F.col("chunk_no") * 2 + 1, F.col("chunk_no") * 2 + 2)).alias("b")
    return parts.select(F.col("chunk_no").alias("a"), F.col("values").alias("x"), partner).join(other, "b")


def _with_distances(pairs: DataFrame, spec: FeatureSpec) -> DataFrame:
    """``pairs (a, b, x, y)`` with their feature distance ``fd`` and true distance ``d``."""
    apart = F.zip_with("x", "y", lambda p, q: (p - q).cast("double"))
    on_axis = [F.aggregate(F.zip_with(apart, F.array(*[F.lit(float(v)) for v in row]), lambda d, v: d * v), F.lit(0.0), lambda s, z: s + z) for row in spec.basis()]
    squared = sum((w * v * v for w, v in zip(spec.weights()[1:], on_axis[1:], strict=True)), spec.weights()[0] * on_axis[0] * on_axis[0])
    return pairs.select("a", "b", F.sqrt(squared / spec.scale).alias("fd"), columns.l2("x", "y").alias("d"))


def lower_bound_check(spark: SparkSession, sf: str) -> DataFrame:
    pairs, out = _window_pairs(spark, sf, 256), None
    for kind in ("haar", "dft", "dft_sym"):
        bad = _with_distances(pairs, FeatureSpec(kind, 256)).where(F.col("fd") > F.col("d") * (1 + 1e-9) + 1e-6).select("a", "b")
        out = bad if out is None else out.unionByName(bad)
    return out


def piece_bound_check(spark: SparkSession, sf: str, p: int = 4) -> DataFrame:
    pairs = _window_pairs(spark, sf, 256)
    n = 256 // p
    piece = lambda i: columns.l2sq(F.slice("x", i * n + 1, n), F.slice("y", i * n + 1, n))
    return pairs.where(F.least(*[piece(i) for i in range(p)]) * p > columns.l2sq("x", "y")).select("a", "b")


def slice_bound_check(spark: SparkSession, sf: str) -> DataFrame:
    pairs = _window_pairs(spark, sf, 256)
    return pairs.where(columns.l2sq(F.slice("x", 31, 100), F.slice("y", 31, 100)) > columns.l2sq("x", "y")).select("a", "b")


add("lower_bound_check", lower_bound_check, _EMPTY_PAIRS)
add("piece_bound_check", piece_bound_check, _EMPTY_PAIRS)
add("slice_bound_check", slice_bound_check, _EMPTY_PAIRS)


# Matching

def _scan(seq: str, length: int, share: float | None, js: tuple[int, ...] = JS) -> Query:
    def run(spark: SparkSession, sf: str) -> DataFrame:
        seqs, queries = _set(spark, sf, seq, length, share, js)
        return mt.match_scan(seqs, queries)

    return run


def _ddm(seq: str, length: int, share: float | None, spec: FeatureSpec, boxes: mt.Boxing | None = None, js: tuple[int, ...] = JS, early: bool = False) -> Query:
    def run(spark: SparkSession, sf: str) -> DataFrame:
        seqs, queries = _set(spark, sf, seq, length, share, js)
        return mt.match_ddm(seqs, materialise(ix.build_point_index(seqs, spec), "index"), queries, spec, boxes, early)

    return run


def _sdm_index(seqs: DataFrame, spec: FeatureSpec, boxing: str | int) -> DataFrame:
    if boxing == "points":
        return ix.build_sliding_point_index(seqs, spec)
    return ix.build_box_index(seqs, spec, fixed=boxing) if isinstance(boxing, int) else ix.build_box_index(seqs, spec, eps_hat=0.25)


def _sdm(seq: str, length: int, share: float | None, spec: FeatureSpec, boxing: str | int = 256, js: tuple[int, ...] = JS) -> Query:
    def run(spark: SparkSession, sf: str) -> DataFrame:
        seqs, queries = _set(spark, sf, seq, length, share, js)
        index = materialise(_sdm_index(seqs, spec, boxing), "index")
        return mt.match_sdm(seqs, index, queries, spec, "points" if boxing == "points" else "boxes")

    return run


_walk = sql.brute("walk", 512, JS, 1e-3)
_periodic = sql.brute("periodic", 512, JS, 1e-2)
_balance = {length: sql.brute("balance", length, JS, 1e-2) for length in (512, 768, 1024)}


add("scan_match", _scan("walk", 512, 1e-3), _walk)
add("ddm_point_match", _ddm("walk", 512, 1e-3, PAPER), _walk)
add("ddm_small_match", _ddm("walk", 32, 1e-3, SMALL), sql.brute("walk", 32, JS, 1e-3))
add("ddm_box_match", _ddm("walk", 512, 1e-3, PAPER, 1), _walk)
add("ddm_multi_box_match", _ddm("periodic", 512, 1e-2, PAPER, 4), _periodic)
add("ddm_greedy_box_match", _ddm("periodic", 512, 1e-2, PAPER, ("greedy", 0.25)), _periodic)
add("ddm_fixed_box_match", _ddm("periodic", 512, 1e-2, PAPER, ("points", 32)), _periodic)
add("ddm_identity_match", _ddm("balance", 768, 1e-2, FeatureSpec("identity", 16)), _balance[768])
for key in ("moving", "shifted"):
    add(f"{key}_match", _ddm(key, 512, 1e-2, PAPER, 4), sql.brute(key, 512, JS, 1e-2))
add("normalised_match", _ddm("normalised", 128, 1e-3, FeatureSpec("haar", 64)), sql.brute("normalised", 128, JS, 1e-3))


def _hinted(join: str) -> Query:
    def run(spark: SparkSession, sf: str) -> DataFrame:
        seqs, queries = _set(spark, sf, "balance", 768, 1e-2)
        return mt.verify(mt.ddm_candidates(seqs, ix.build_point_index(seqs, PAPER), queries, PAPER), seqs, queries, join=join)

    return run


for key in ("merge", "shuffle_hash", "broadcast"):
    add(f"verify_{key}_join", _hinted(key), _balance[768])


def stored_index_match(spark: SparkSession, sf: str) -> DataFrame:
    """Chunks and index written, opened again and matched with box probes whose bounds the index's scan takes."""
    path = new_path(spark, "kept")
    index_path = f"{path}/index"
    write_chunks(WORKLOADS["periodic"](spark, sf), f"{path}/seqs")
    seqs = open_chunks(spark, f"{path}/seqs")
    write_index(ix.cluster_index(ix.build_point_index(seqs, PAPER), PAPER), index_path)
    queries = exact_eps2(seqs, draw_queries(seqs, 512, JS), 1e-2)
    return mt.match_ddm(seqs, open_index(spark, index_path), queries, PAPER, 4)


add("stored_index_match", stored_index_match, _periodic)
add("ddm_dft_match", _ddm("periodic", 512, 1e-2, FeatureSpec("dft", 256)), _periodic)
add("ddm_dft_sym_match", _ddm("periodic", 512, 1e-2, FeatureSpec("dft_sym", 256), 4), _periodic)
add("ddm_early_match", _ddm("balance", 768, 1e-2, PAPER, 2, early=True), _balance[768])
add("ddm_noise_match", _ddm("noise", 512, 1e-3, PAPER, 1), sql.brute("noise", 512, JS, 1e-3))
add("sdm_match_exact", _sdm("balance", 512, 1e-2, WIDE), _balance[512])
add("sdm_match_multi", _sdm("balance", 1024, 1e-2, WIDE), _balance[1024])
add("sdm_match_remainder", _sdm("balance", 768, 1e-2, WIDE), _balance[768])
add("sdm_greedy_match", _sdm("balance", 512, 1e-2, WIDE, "greedy"), _balance[512])
add("sdm_dft_match", _sdm("periodic", 512, 1e-2, FeatureSpec("dft", 512)), _periodic)
add("sdm_pt_match", _sdm("periodic", 512, 1e-2, WIDE, "points"), _periodic)
add("multi_seq_match_supplier", _ddm("supplier", 128, 1e-3, FeatureSpec("haar", 64)), sql.brute("supplier", 128, JS, 1e-3))
add("multi_seq_match_user", _ddm("user", 32, 1e-3, SMALL), sql.brute("user", 32, JS, 1e-3))
add("multi_seq_match_type", _ddm("type", 128, 1e-3, FeatureSpec("haar", 64), 4), sql.brute("type", 128, JS, 1e-3))
add("doc_repeat_match", _ddm("words", 192, None, FeatureSpec("haar", 64), 4), sql.brute("words", 192, JS, None))


def _counts(make: Callable[[DataFrame, mt.QuerySet], DataFrame], seq: str, length: int, share: float) -> Query:
    def run(spark: SparkSession, sf: str) -> DataFrame:
        seqs, queries = _set(spark, sf, seq, length, share)
        return metrics.candidate_counts(make(seqs, queries), queries)

    return run


_COUNTED = "select qid, count(c.qid) as raw, count(distinct (c.sid, c.off)) filter (where c.qid is not null) as distinct_slices from qv left join c using (qid) group by qid"
_ddm_walk = sql.ddm_candidates("walk", 512, JS, 1e-3, PAPER)
_sdm_walk = sql.sdm_candidates("walk", 512, JS, 1e-3, WIDE, 256)


def _ddm_cands(spec: FeatureSpec, boxes: int | None = None) -> Callable[[DataFrame, mt.QuerySet], DataFrame]:
    return lambda seqs, queries: mt.ddm_candidates(seqs, materialise(ix.build_point_index(seqs, spec), "index"), queries, spec, boxes)


def _sdm_cands(spec: FeatureSpec, boxing: str | int) -> Callable[[DataFrame, mt.QuerySet], DataFrame]:
    return lambda seqs, queries: mt.sdm_candidates(seqs, materialise(_sdm_index(seqs, spec, boxing), "index"), queries, spec, "points" if boxing == "points" else "boxes")


add("ddm_candidates", _counts(_ddm_cands(PAPER), "walk", 512, 1e-3), f"{_ddm_walk} {_COUNTED}")
add("ddm_box_candidates", _counts(_ddm_cands(PAPER, 4), "walk", 512, 1e-3), f"{_ddm_walk} {_COUNTED}")
add("sdm_candidates", _counts(_sdm_cands(WIDE, 256), "walk", 512, 1e-3), f"{_sdm_walk} {_COUNTED}")


def window_size_effect(spark: SparkSession, sf: str) -> DataFrame:
    seqs, queries = _set(spark, sf, "walk", 512, 1e-3)
    out = None
    for w in (64, 128, 256):
        rows = metrics.candidate_counts(_ddm_cands(FeatureSpec("haar", w))(seqs, queries), queries).withColumn("w", F.lit(w))
        out = rows if out is None else out.unionByName(rows)
    return out


def _by_window(w: int) -> str:
    return f"select * from ({sql.ddm_candidates('walk', 512, JS, 1e-3, FeatureSpec('haar', w))} {_COUNTED}), (select {w} as w)"


add("window_size_effect", window_size_effect, " union all ".join(map(_by_window, (64, 128, 256))))


def feature_count_effect(spark: SparkSession, sf: str) -> DataFrame:
    """More features leave fewer candidates."""
    seqs, queries = _set(spark, sf, "walk", 512, 1e-3)
    out = None
    for f in (1, 2, 4, 6):
        rows = metrics.candidate_counts(_ddm_cands(FeatureSpec("haar", 256, f))(seqs, queries), queries).withColumn("f", F.lit(f))
        out = rows if out is None else out.unionByName(rows)
    return out


add("feature_count_effect", feature_count_effect, " union all ".join(f"select * from ({sql.ddm_candidates('walk', 512, JS, 1e-3, FeatureSpec('haar', 256, f))} {_COUNTED}), (select {f} as f)" for f in (1, 2, 4, 6)))


def ddm_per_offset_candidates(spark: SparkSession, sf: str) -> DataFrame:
    """Candidates with the tolerance divided by each slice's own number of whole windows."""
    seqs, queries = _set(spark, sf, "balance", 768, 1e-2)
    index = materialise(ix.build_point_index(seqs, PAPER), "index")
    return metrics.candidate_counts(mt.ddm_candidates(seqs, index, queries, PAPER, 2, per_offset_p=True), queries)


_held = "((c0.off + 767) // 256 - (c0.off + 254) // 256)"
add("ddm_per_offset_candidates", ddm_per_offset_candidates, f"""{sql.ddm_candidates('balance', 768, JS, 1e-2, PAPER).replace('c as (select', 'c0 as (select')},
c as (select c0.* from c0 join x on x.qid = c0.qid and x.i = c0.i join p on p.sid = c0.sid and p.dw_off = c0.at join t on t.qid = c0.qid where {_held} * ({sql.near(PAPER, 'p', 'x')}) <= t.eps2 * {PAPER.scale}) {_COUNTED}""")


def point_filter_effect(spark: SparkSession, sf: str) -> DataFrame:
    """Candidates of the sliding-data matcher that storing points instead of boxes would not raise."""
    seqs, queries = _set(spark, sf, "periodic", 512, 1e-2)
    box, points = (mt.distinct_candidates(_sdm_cands(WIDE, b)(seqs, queries)) for b in (256, "points"))
    return box.exceptAll(points).groupBy("qid").agg(F.count("*").alias("only_boxes"))


_pbox, _ppt = sql.sdm_candidates("periodic", 512, JS, 1e-2, WIDE, 256), sql.sdm_candidates("periodic", 512, JS, 1e-2, WIDE, None)
add("point_filter_effect", point_filter_effect, f"select qid, count(*) as only_boxes from (select * from ({_pbox} select distinct qid, sid, off from c) except select * from ({_ppt} select distinct qid, sid, off from c)) group by qid")
_NO_CANDIDATES = "select '' as qid, cast(0 as int) as i, '' as sid, cast(0 as bigint) as off where false"


def index_level_filter_gap(spark: SparkSession, sf: str) -> DataFrame:
    """Candidates that point probes and box probes don't share; none expected."""
    seqs, queries = _set(spark, sf, "periodic", 512, 1e-2)
    index = materialise(ix.build_point_index(seqs, PAPER), "index")
    a, b = (mt.ddm_candidates(seqs, index, queries, PAPER, n).select("qid", "i", "sid", "off") for n in (None, 3))
    return a.exceptAll(b).unionByName(b.exceptAll(a))


add("index_level_filter_gap", index_level_filter_gap, _NO_CANDIDATES)


def false_dismissals(spark: SparkSession, sf: str) -> DataFrame:
    seqs, queries = _set(spark, sf, "balance", 768, 1e-2)
    scan = mt.match_scan(seqs, queries)
    out = None
    for cands in (_ddm_cands(PAPER), _ddm_cands(FeatureSpec("dft", 256)), _sdm_cands(WIDE, 256), _sdm_cands(WIDE, "greedy")):
        missed = metrics.false_dismissals(cands(seqs, queries), scan)
        out = missed if out is None else out.unionByName(missed)
    return out


add("false_dismissals", false_dismissals, "select '' as qid, '' as sid, cast(0 as bigint) as off where false")


def false_alarms(spark: SparkSession, sf: str) -> DataFrame:
    seqs, queries = _set(spark, sf, "walk", 512, 1e-3)
    scan = materialise(mt.match_scan(seqs, queries), "scan")
    out = None
    for name, cands in (("ddm", _ddm_cands(PAPER)), ("sdm", _sdm_cands(WIDE, 256))):
        n = metrics.false_alarms(cands(seqs, queries), scan).groupBy("qid").agg(F.count("*").alias("alarms"))
        rows = queries.lengths(spark).select("qid").join(n, "qid", "left").fillna(0).withColumn("method", F.lit(name))
        out = rows if out is None else out.unionByName(rows)
    return out


_ALARMS = "select qid, count(x.off) as alarms, '{0}' as method from qv left join (select qid, sid, off from c except select qid, sid, off from d join t using (qid) where d2 <= eps2) x using (qid) group by qid"
add("false_alarms", false_alarms, f"select * from ({_ddm_walk} {_ALARMS.format('ddm')}) union all select * from ({_sdm_walk} {_ALARMS.format('sdm')})")


def alarm_attribution(spark: SparkSession, sf: str) -> DataFrame:
    """Where the sliding-data matcher's false alarms come from: pieces (two of 512 here), features, boxes."""
    seqs, queries = _set(spark, sf, "balance", 1024, 1e-2)
    pieces = mt.exact_pieces(seqs, queries, WIDE.w)
    return metrics.attribution(pieces, _sdm_cands(WIDE, "points")(seqs, queries), _sdm_cands(WIDE, 256)(seqs, queries), mt.match_scan(seqs, queries), queries)


_N = "select qid, count(distinct (c.sid, c.off)) filter (where c.qid is not null) as n from qv left join c using (qid) group by qid"
_half = lambda a, b: f"list_dot_product({a}, {a}) - 2 * list_dot_product({a}, {b}) + list_dot_product({b}, {b})"
_exact_pieces = sql.brute("balance", 1024, JS, 1e-2, f"""select qid, count(*) filter (where 2 * nearest <= eps2) as pieces, count(*) filter (where d2 <= eps2) as matches
from (select s.sid, s.off, qv.qid, least({_half('v[1:512]', 'qv[1:512]')}, {_half('v[513:1024]', 'qv[513:1024]')}) as nearest from s, qv where len(v) = 1024) join d using (qid, sid, off) join t using (qid) group by qid""")
_box_1024, _point_1024 = (sql.sdm_candidates("balance", 1024, JS, 1e-2, WIDE, m) for m in (256, None))
add("alarm_attribution", alarm_attribution, f"select a.qid, m.pieces - m.matches as by_pieces, p.n - m.pieces as by_features, a.n - p.n as by_boxes from ({_box_1024} {_N}) a join ({_point_1024} {_N}) p using (qid) join ({_exact_pieces}) m using (qid)")


def probe_counts(spark: SparkSession, sf: str) -> DataFrame:
    """Range probes of each query as the probes are made: by point, by box (4 for each query), by piece."""
    out = None
    for length in (512, 768, 1024):
        _, queries = _set(spark, sf, "balance", length, None, (0, 5))
        rows = metrics.probe_counts(spark, queries, PAPER, WIDE, 4)
        out = rows if out is None else out.unionByName(rows)
    return out


add("probe_counts", probe_counts, " union all ".join(f"select qid, cast(count(*) - 255 as bigint) as ddm_point, cast(4 as bigint) as ddm_box, cast(count(*) // 512 as bigint) as sdm from (with {sql.queried('balance', length, (0, 5))} select * from q) group by qid" for length in (512, 768, 1024)))


def feature_tightness(spark: SparkSession, sf: str) -> DataFrame:
    """Mean feature distance over true distance of window pairs, by number of Haar features: more are tighter."""
    pairs, out = _window_pairs(spark, sf, 256), None
    for f in (1, 2, 4, 6):
        rows = metrics.tightness(_with_distances(pairs, FeatureSpec("haar", 256, f))).select(F.lit("haar").alias("kind"), F.lit(f).alias("f"), F.round("tightness", 6).alias("tightness"))
        out = rows if out is None else out.unionByName(rows)
    return out


def transform_tightness(spark: SparkSession, sf: str) -> DataFrame:
    """The same by feature map, six features each."""
    pairs, out = _window_pairs(spark, sf, 256), None
    for kind in ("haar", "dft", "dft_sym"):
        rows = metrics.tightness(_with_distances(pairs, FeatureSpec(kind, 256))).select(F.lit(kind).alias("kind"), F.round("tightness", 6).alias("tightness"))
        out = rows if out is None else out.unionByName(rows)
    return out


_haar6 = FeatureSpec("haar", 256)
_tight = f"""with e as materialized ({sql.SEQUENCES['balance']}), {sql.disjoint(_haar6)},
v as (select (pos - 1) // 256 as k, list(cast(iv as double) order by pos) as v from e group by 1 having count(*) = 256),
x as (select (p.dw_off - 1) // 256 as k, p.*, v.v from p join v on v.k = (p.dw_off - 1) // 256),
d as (select a, b, list_distance(a.v, b.v) as d from x a, x b where b.k in (2 * a.k + 1, 2 * a.k + 2))"""
add("feature_tightness", feature_tightness, " union all ".join(f"select 'haar' as kind, {f} as f, round(avg(sqrt(({sql.near(FeatureSpec('haar', 256, f), 'a', 'b')}) / {FeatureSpec('haar', 256, f).scale}.0) / d), 6) as tightness from ({_tight} select * from d) where d > 0" for f in (1, 2, 4, 6)))
_dft_terms = ["1.0", "cos(2*pi()*r/256)", "-sin(2*pi()*r/256)", "cos(4*pi()*r/256)", "-sin(4*pi()*r/256)", "cos(6*pi()*r/256)"]
_dft_near = lambda weights: " + ".join(f"{w} * power(a.g{i} - b.g{i}, 2)" for i, w in enumerate(weights))
_dft_pairs = f"""{_tight}, g as (select (pos - 1) // 256 as k, {', '.join(f'sum(iv * {t}) / 16 as g{i}' for i, t in enumerate(_dft_terms))} from (select *, (pos - 1) % 256 as r from e) group by 1)
select a, b, d.d from (select d.d, d.a.k as ka, d.b.k as kb from d) d join g a on a.k = ka join g b on b.k = kb where d.d > 0"""
add("transform_tightness", transform_tightness, f"select 'haar' as kind, round(avg(sqrt(({sql.near(_haar6, 'a', 'b')}) / {_haar6.scale}.0) / d), 6) as tightness from ({_tight} select * from d) where d > 0 union all " + " union all ".join(f"select '{kind}' as kind, round(avg(sqrt({_dft_near(weights)}) / d), 6) as tightness from ({_dft_pairs})" for kind, weights in (("dft", [1] * 6), ("dft_sym", [1, 2, 2, 2, 2, 2]))))


def transform_effect(spark: SparkSession, sf: str) -> DataFrame:
    """Candidates of the disjoint-data matcher by feature map, on the same queries."""
    seqs, queries = _set(spark, sf, "walk", 512, 1e-3)
    out = None
    for kind in ("haar", "dft", "dft_sym"):
        rows = metrics.candidate_counts(_ddm_cands(FeatureSpec(kind, 256))(seqs, queries), queries).withColumn("kind", F.lit(kind))
        out = rows if out is None else out.unionByName(rows)
    return out


add("transform_effect", transform_effect)


def box_index_greedy_gaps(spark: SparkSession, sf: str) -> DataFrame:
    """Sliding windows that the greedy boxes of their sequence do not hold exactly once, by place and by bounds; none
    expected."""
    seqs = write_chunks(WORKLOADS["periodic"](spark, sf))
    boxes = materialise(ix.build_box_index(seqs, WIDE, eps_hat=0.25), "boxes").withColumnRenamed("sid", "bsid").withColumn("block", F.explode(F.sequence(F.floor(F.col("start_off") / 4096), F.floor(F.col("end_off") / 4096))))
    points = ix.build_sliding_point_index(seqs, WIDE).withColumn("block", F.floor(F.col("off") / 4096))
    inside = F.lit(True)
    for i in range(WIDE.size):
        inside = inside & F.col(f"f{i}").between(F.col(f"lo{i}"), F.col(f"hi{i}"))
    held = (F.col("sid") == F.col("bsid")) & (points["block"] == boxes["block"]) & F.col("off").between(F.col("start_off"), F.col("end_off"))
    return points.join(boxes, held, "left").groupBy("sid", "off").agg(F.count(F.when(inside, 1)).alias("n")).where("n <> 1").select("sid", "off")


add("box_index_greedy_gaps", box_index_greedy_gaps, "select '' as sid, cast(0 as bigint) as off where false")

SHARES = (1e-4, 1e-3, 1e-2, 1e-1)


def selectivity_sweep(spark: SparkSession, sf: str) -> DataFrame:
    seqs = write_chunks(WORKLOADS["balance"](spark, sf))
    drawn, out = draw_queries(seqs, 512, JS), None
    for s, queries in zip(SHARES, exact_eps2_many(seqs, drawn, list(SHARES)), strict=True):
        eps = spark.createDataFrame([(q, int(e)) for q, e in queries.eps2.items()], "qid string, eps2 bigint")
        rows = metrics.selectivity(mt.match_scan(seqs, queries), seqs, queries).join(eps, "qid").withColumn("s", F.lit(s))
        rows = rows.select("s", "qid", "eps2", "matches", F.round("selectivity", 9).alias("selectivity"))
        out = rows if out is None else out.unionByName(rows)
    return out


add("selectivity_sweep", selectivity_sweep, " union all ".join(f"select * from ({sql.brute('balance', 512, JS, s, f'select cast({s} as double) as s, qid, eps2, count(*) as matches, round(count(*) / any_value(slices), 9) as selectivity from r join t using (qid) where d2 <= eps2 group by qid, eps2')})" for s in SHARES))


def page_access_data(spark: SparkSession, sf: str) -> DataFrame:
    seqs, queries = _set(spark, sf, "walk", 512, 1e-3)
    return metrics.data_pages(_ddm_cands(PAPER)(seqs, queries), queries)


add("page_access_data", page_access_data, f"{_ddm_walk} select qid, count(distinct (sid, page)) as data_pages from (select qid, sid, unnest(range((off - 1) // 512, (off + 510) // 512 + 1)) as page from c) group by qid")


def page_access_index(spark: SparkSession, sf: str) -> DataFrame:
    seqs, queries = _set(spark, sf, "walk", 512, 1e-3)
    nodes = ix.pack_nodes(materialise(ix.build_point_index(seqs, PAPER), "index"), PAPER)
    return metrics.index_pages(materialise(nodes, "tree"), PAPER, queries, "ddm")


add("page_access_index", page_access_index)


def storage_ratio(spark: SparkSession, sf: str) -> DataFrame:
    out = None
    for name in ("balance", "walk", "periodic"):
        n = lengths(WORKLOADS[name](spark, sf))
        rows = n.groupBy("sid").agg(F.sum(F.floor(F.col("n") / 256)).alias("ddm_records"), F.sum(F.ceil((F.col("n") - 511) / 256)).alias("sdm_records"), F.sum(F.floor(F.col("n") / 256)).alias("ddm_transforms"), F.sum(F.col("n") - 511).alias("sdm_transforms"))
        out = rows if out is None else out.unionByName(rows)
    return out.select("sid", "ddm_records", "sdm_records", "ddm_transforms", "sdm_transforms")


add("storage_ratio", storage_ratio, " union all ".join(f"select sid, count(*) // 256 as ddm_records, (count(*) - 511 + 255) // 256 as sdm_records, count(*) // 256 as ddm_transforms, count(*) - 511 as sdm_transforms from ({sql.SEQUENCES[s]}) group by sid" for s in ("balance", "walk", "periodic")))
add("transform_ratio", lambda spark, sf: metrics.transform_counts(WORKLOADS["walk"](spark, sf), 256, 512), f"select cast(count(*) // 256 as bigint) as ddm, cast(count(*) - 511 as bigint) as sdm from ({sql.SEQUENCES['walk']})")
for key in ("balance", "walk", "periodic"):
    add(f"index_build_cost_{key}", partial(experiments.build_costs, workloads=(key,)))
add("box_count_ablation", lambda spark, sf: experiments.box_count_ablation(spark, sf, "balance"))


def relative_candidates(spark: SparkSession, sf: str) -> DataFrame:
    """Distinct candidates of both methods with fixed boxes, and their ratio, by workload and query."""
    out = None
    for name, share in (("balance", 1e-3), ("walk", 1e-3), ("periodic", 1e-3)):
        seqs, queries = _set(spark, sf, name, 512, share)
        a = metrics.candidate_counts(_ddm_cands(PAPER)(seqs, queries), queries).select("qid", F.col("distinct_slices").alias("ddm"))
        b = metrics.candidate_counts(_sdm_cands(WIDE, 256)(seqs, queries), queries).select("qid", F.col("distinct_slices").alias("sdm"))
        rows = a.join(b, "qid").select(F.lit(name).alias("workload"), "qid", "ddm", "sdm", F.round(F.col("sdm") / F.greatest("ddm", F.lit(1)), 6).alias("ratio"))
        out = rows if out is None else out.unionByName(rows)
    return out


add("relative_candidates", relative_candidates, " union all ".join(f"select '{s}' as workload, a.qid, a.n as ddm, b.n as sdm, round(b.n / greatest(a.n, 1), 6) as ratio from ({sql.ddm_candidates(s, 512, JS, 1e-3, PAPER)} {_N}) a join ({sql.sdm_candidates(s, 512, JS, 1e-3, WIDE, 256)} {_N}) b using (qid)" for s in ("balance", "walk", "periodic")))
for key in ("balance", "walk", "periodic"):
    for case in ("A", "B", "C", "C_dft"):
        add(f"experiment_case_{case.lower()}_{key}", partial(experiments.compare, workloads=(key,), case=case))
    add(f"experiment_times_{key}", partial(experiments.race, workload=key, shares=(1e-4, 1e-3, 1e-2, 1e-1)))

#: The selectivities of the grid that SQL checks, at which no setting is left out on the tables given.
GRID_SHARES = (1e-3, 1e-2, 1e-1)


def _grid(workload: str, length: int) -> Query:
    """Raw and distinct candidates and data pages of both methods, fixed boxes, for every query and selectivity."""

    def run(spark: SparkSession, sf: str) -> DataFrame:
        seqs = write_chunks(WORKLOADS[workload](spark, sf))
        point, box, a, b, _ = experiments.indexes(seqs, experiments.CASES["A_fixed"])
        rows = experiments.costs(seqs, experiments.settings(seqs, (length,), GRID_SHARES), point, box, a, b, False)
        return rows.select(F.split("qid", "@")[0].alias("qid"), "s", "ddm_raw", "ddm", "ddm_data", "sdm_raw", "sdm", "sdm_data")

    return run


def _grid_sql(workload: str, length: int) -> str:
    page = f"unnest(range((off - 1) // 512, (off + {length - 2}) // 512 + 1))"

    def told(c: str, method: str) -> str:
        return f"""{method}_n as (select qid, count(*) as raw, count(distinct (sid, off)) as n from {c} group by qid),
{method}_p as (select qid, count(distinct (sid, page)) as pages from (select qid, sid, {page} as page from (select distinct qid, sid, off from {c})) group by qid)"""

    columns = ", ".join(f"coalesce({m}_n.raw, 0) as {m}_raw, coalesce({m}_n.n, 0) as {m}, coalesce({m}_p.pages, 0) as {m}_data" for m in ("ddm", "sdm"))
    joined = " ".join(f"left join {m}_{t} on {m}_{t}.qid = qv.qid" for m in ("ddm", "sdm") for t in "np")
    return f"""{sql.grid(workload, length, JS, GRID_SHARES, PAPER, WIDE, 256)},
{told('cd', 'ddm')},
{told('c', 'sdm')}
select split_part(qv.qid, '@', 1) as qid, cast(split_part(qv.qid, '@', 2) as double) as s, {columns} from qv {joined}"""


for key in ("balance", "walk", "periodic"):
    for size in experiments.LENGTHS:
        add(f"experiment_grid_{key}_{size}", _grid(key, size), _grid_sql(key, size))


# Results by sequence, with metadata, and between methods

_supplier = sql.brute("supplier", 128, JS, 1e-3)


def match_sequences_semi(spark: SparkSession, sf: str) -> DataFrame:
    seqs, queries = _set(spark, sf, "supplier", 128, 1e-3)
    return lengths(seqs).join(mt.match_scan(seqs, queries), "sid", "left_semi")


add("match_sequences_semi", match_sequences_semi, sql.brute("supplier", 128, JS, 1e-3, "select sid, n from n where sid in (select sid from d join t using (qid) where d2 <= eps2)"))


def best_match_per_seq(spark: SparkSession, sf: str) -> DataFrame:
    seqs, queries = _set(spark, sf, "supplier", 128, None)
    near = mt.scan_distances(seqs, queries, False, 1)
    return near.groupBy("qid", "sid").agg(F.min_by("off", F.struct("d2", "off")).alias("off"), F.min("d2").alias("d2"))


add("best_match_per_seq", best_match_per_seq, sql.brute("supplier", 128, JS, None, "select qid, sid, arg_min(off, (d2, off)) as off, min(d2) as d2 from d group by qid, sid"))


def match_with_nation(spark: SparkSession, sf: str) -> DataFrame:
    found = _ddm("supplier", 128, 1e-3, FeatureSpec("haar", 64))(spark, sf).withColumn("s_suppkey", F.col("sid").cast("bigint"))
    s, n, r = (read_table(spark, sf, t) for t in ("supplier", "nation", "region"))
    named = found.join(s, "s_suppkey").join(n, F.col("s_nationkey") == F.col("n_nationkey")).join(r, F.col("n_regionkey") == F.col("r_regionkey"))
    return named.select("qid", "off", "d2", "s_name", "n_name", "r_name")


add("match_with_nation", match_with_nation, sql.brute("supplier", 128, JS, 1e-3, "select qid, off, d2, s_name, n_name, r_name from d join t using (qid) join supplier on s_suppkey = cast(sid as bigint) join nation on s_nationkey = n_nationkey join region on n_regionkey = r_regionkey where d2 <= eps2"))
_both = sql.brute("balance", 512, JS, 1e-2, "select qid, sid, off from d join t using (qid) where d2 <= eps2")


def _two(kind: str) -> Query:
    def run(spark: SparkSession, sf: str) -> DataFrame:
        seqs, queries = _set(spark, sf, "balance", 512, 1e-2)
        a = mt.match_ddm(seqs, materialise(ix.build_point_index(seqs, PAPER), "index"), queries, PAPER, 2).select("qid", "sid", "off")
        b = mt.match_sdm(seqs, materialise(_sdm_index(seqs, WIDE, 256), "index"), queries, WIDE).select("qid", "sid", "off")
        if kind == "outer":
            x, y = a.withColumn("ddm", F.lit(1)), b.withColumn("sdm", F.lit(1))
            return x.join(y, ["qid", "sid", "off"], "full_outer").select("qid", "sid", "off", F.coalesce("ddm", F.lit(0)).alias("ddm"), F.coalesce("sdm", F.lit(0)).alias("sdm"))
        return a.union(b).distinct() if kind == "union" else a.intersect(b) if kind == "intersect" else a.exceptAll(b)

    return run


add("outer_join_methods", _two("outer"), f"select *, 1 as ddm, 1 as sdm from ({_both})")
add("union_methods", _two("union"), _both)
add("intersect_methods", _two("intersect"), _both)
add("except_methods", _two("except"), "select '' as qid, '' as sid, cast(0 as bigint) as off where false")


def benchmark_token_match(spark: SparkSession, sf: str) -> DataFrame:
    """Where the word lengths of the first 32 words of each benchmark passage stand in documents; whole passages of any
    length are the job of ``benchmark_passage_match``."""
    docs = write_chunks(WORKLOADS["words"](spark, sf))
    passages = word_lengths(read_table(spark, sf, "benchmark"), "item_id").where("pos <= 32")
    full = passages.groupBy("sid").agg(F.count("*").alias("n")).where("n = 32").select("sid")
    queries = mt.QuerySet.collect(passages.join(full, "sid").select(F.col("sid").alias("qid"), F.col("pos").alias("k"), "iv"), 0)
    return mt.match_ddm(docs, materialise(ix.build_point_index(docs, SMALL), "index"), queries, SMALL).select("qid", "sid", "off")


add("benchmark_token_match", benchmark_token_match, rf"""with e as materialized ({sql.SEQUENCES['words']}),
b as (select cast(item_id as varchar) as qid, list_transform(string_split_regex(text, '\s+')[1:32], lambda x: length(x)) as qv from benchmark),
s as (select sid, pos as off, list(iv) over (partition by sid order by pos rows between current row and 31 following) as v from e)
select qid, sid, off from s join b on v = qv where len(v) = 32""")


#: Windows for passages, and the shortest passage that is sure to hold one of the disjoint windows.
PASSAGE_SPECS = tuple((spec, 2 * spec.w - 1) for spec in (SMALL, FeatureSpec("haar", 8)))


def benchmark_passage_match(spark: SparkSession, sf: str) -> DataFrame:
    """Where the word lengths of whole benchmark passages stand in documents. The window goes by the passage's length;
    passages too short for any are scanned for."""
    docs = write_chunks(WORKLOADS["words"](spark, sf))
    left = mt.QuerySet.collect(word_lengths(read_table(spark, sf, "benchmark"), "item_id").select(F.col("sid").alias("qid"), F.col("pos").alias("k"), "iv"), 0)
    out = None
    for spec, shortest in (*PASSAGE_SPECS, (None, 0)):
        mine = {q: v for q, v in left.values.items() if len(v) >= shortest}
        left = mt.QuerySet({q: v for q, v in left.values.items() if q not in mine}, left.eps2)
        if mine or (spec is None and out is None):
            queries = mt.QuerySet(mine, dict.fromkeys(mine, 0))
            found = mt.match_ddm(docs, materialise(ix.build_point_index(docs, spec), "index"), queries, spec) if spec else mt.match_scan(docs, queries)
            found = found.select("qid", "sid", "off")
            out = found if out is None else out.unionByName(found)
    return out


add("benchmark_passage_match", benchmark_passage_match, rf"""with e as materialized ({sql.SEQUENCES['words']}),
w as materialized (select sid, list(iv order by pos) as v from e group by sid),
b as (select cast(item_id as varchar) as qid, list_transform(string_split_regex(text, '\s+'), lambda x: length(x)) as qv from benchmark)
select qid, sid, pos as off from e join b on iv = qv[1] join w using (sid) where v[pos:pos + len(qv) - 1] = qv""")


# Whole matching

def _vector_queries(spark: SparkSession, sf: str) -> tuple[DataFrame, DataFrame]:
    v = read_table(spark, sf, "embeddings").select("vec_id", "embedding")
    return v, v.where("vec_id % 100 = 0").select(F.col("vec_id").cast("string").alias("qid"), "embedding")


def whole_match_embeddings(spark: SparkSession, sf: str) -> DataFrame:
    v, q = _vector_queries(spark, sf)
    return mt.match_whole(v, q, 1.0, FeatureSpec("haar", 64), "vec_id", "embedding").select("qid", "vec_id")


def whole_knn_embeddings(spark: SparkSession, sf: str) -> DataFrame:
    v, q = _vector_queries(spark, sf)
    double = lambda c: F.transform(c, lambda x: x.cast("double"))
    d = v.join(F.broadcast(q.select("qid", F.col("embedding").alias("q"))), F.lit(True)).withColumn("d", columns.l2(double("embedding"), double("q")))
    order = Window.partitionBy("qid").orderBy("d", "vec_id")
    return d.withColumn("rank", F.row_number().over(order)).where("rank <= 5").select("qid", "vec_id", "rank")


_vectors = "with q as (select cast(vec_id as varchar) as qid, embedding::double[] as q from embeddings where vec_id % 100 = 0), d as (select qid, vec_id, list_distance(embedding::double[], q) as d from embeddings, q)"
add("whole_match_embeddings", whole_match_embeddings, f"{_vectors} select qid, vec_id from d where d <= 1.0")
add("whole_knn_embeddings", whole_knn_embeddings, f"{_vectors} select qid, vec_id, rank from (select qid, vec_id, row_number() over (partition by qid order by d, vec_id) as rank from d) where rank <= 5")
