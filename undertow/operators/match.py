"""Matching: candidates from an index, their verification against the data, and the exact scan.

Queries are a stated set of bounded size that every task holds; the data side is never collected. ``queries`` are
a ``QuerySet``; results are DataFrames keyed by ``qid``.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass
from functools import reduce
from operator import and_, or_

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from undertow.functions.bounds import pieces_ddm, pieces_sdm, slack
from undertow.functions.features import FeatureSpec, box_d2, feature_d2, window_features
from undertow.session import materialise
from undertow.sources.chunks import CHUNK, MOST_KEYS, Sequences, Store, chunks, lengths, value_type

#: Entries of all queries of a set together; beyond this, match the set in parts.
MOST_ENTRIES = 5_000_000
#: Probe points that are broadcast; more are joined by a shuffle.
MOST_BROADCAST = 200_000
#: Entries of a query, and slices, from which a scan goes by Fourier transforms.
LEAST_FOURIER = 64
#: Candidates of a chunk and query from which the distances of all the chunk's whole-number slices are had for less.
MANY = 128
#: Ranges that a box probe puts into the index's scan.
MOST_BOUNDS = 64


@dataclass
class QuerySet:
    values: dict[str, np.ndarray]
    eps2: dict[str, float]

    @classmethod
    def collect(cls, queries: DataFrame, eps2: dict[str, float] | float) -> QuerySet:
        """From ``queries (qid, k, iv)``; one squared tolerance for all or one each."""
        rows = queries.select("qid", "k", "iv").limit(MOST_ENTRIES + 1).collect()
        if len(rows) > MOST_ENTRIES:
            raise ValueError(f"a query set holds {MOST_ENTRIES} entries at most; match it in parts")
        by: dict[str, list] = {}
        for qid, k, v in rows:
            by.setdefault(qid, []).append((k, v))
        values = {q: np.array([v for _, v in sorted(x)]) for q, x in sorted(by.items())}
        return cls(values, eps2 if isinstance(eps2, dict) else dict.fromkeys(values, eps2))

    def parts(self, most: int = MOST_ENTRIES) -> Iterator[QuerySet]:
        """The queries in sets of at most ``most`` entries each, one query at least: whatever a set is matched with
        can be done part by part, and the results united."""
        mine, total = [], 0
        for qid, v in self.values.items():
            if mine and total + len(v) > most:
                yield self.only(mine)
                mine, total = [], 0
            mine.append(qid)
            total += len(v)
        if mine:
            yield self.only(mine)

    def only(self, qids: list[str]) -> QuerySet:
        return QuerySet({q: self.values[q] for q in qids}, {q: self.eps2[q] for q in qids})

    @property
    def longest(self) -> int:
        return max((len(v) for v in self.values.values()), default=1)

    def lengths(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame([(q, len(v)) for q, v in self.values.items()], "qid string, l int")


def _limit(spec: FeatureSpec, eps2: float, p: int, most_norm: float) -> tuple[int, float]:
    """(factor, limit) so that a point passes if factor * scaled squared distance <= limit."""
    if spec.exact:
        return p, int(np.floor(eps2)) * spec.scale
    radius = (eps2 / p) ** 0.5
    return 1, (radius + slack(spec.size, spec.w, most_norm, radius)) ** 2


def pieces_of(length: int, w: int, method: str) -> int:
    """The number of pieces that divides a method's squared tolerance."""
    return pieces_ddm(length, w) if method == "ddm" else pieces_sdm(length, w)


def _axis_radius(spec: FeatureSpec, factor: int, limit: float, axis: int) -> float:
    """How far apart two points that pass can be on one axis."""
    return (limit / factor / spec.weights()[axis]) ** 0.5 * (1 + 1e-12) + (1e-6 if spec.exact else 0.0)


def _probe_rows(spec: FeatureSpec, queries: QuerySet, method: str, most_norm: float) -> list[tuple[str, int, int, int, float, np.ndarray]]:
    """(qid, i, shift, factor, limit, point) for each window of each query; a hit at window offset o stands for
    the slice that begins at o - shift."""
    out = []
    for qid, v in queries.values.items():
        p = pieces_of(len(v), spec.w, method)
        starts = np.arange(len(v) - spec.w + 1) if method == "ddm" else np.arange(p) * spec.w
        factor, limit = _limit(spec, queries.eps2[qid], p, most_norm)
        out += [(qid, n + 1, int(s), factor, limit, x) for n, (s, x) in enumerate(zip(starts, window_features(v, starts, spec), strict=True))]
    return out


def probe_points(index: DataFrame, spec: FeatureSpec, queries: QuerySet, method: str, key: str, most_norm: float = 0.0) -> DataFrame:
    """``qid, i, sid, at, shift, near, lim``: index points within reach of a query window, with the scaled squared
    distance and its limit. Points meet in cells of the first
    axis as wide as the largest reach, so a window looks into three cells."""
    spark = index.sparkSession
    rows = _probe_rows(spec, queries, method, most_norm)
    if not rows:
        return spark.createDataFrame([], f"qid string, i int, sid string, at bigint, shift bigint, near {spec.type}, lim {spec.type}")
    width = max(1e-9 if not spec.exact else 1, max(_axis_radius(spec, r[3], r[4], 0) for r in rows))
    schema = "qid string, i int, shift bigint, factor bigint, lim {0}, ".format(spec.type) + ", ".join(f"q{n} {spec.type}" for n in range(spec.size))
    cast = int if spec.exact else float
    points = spark.createDataFrame([(q, i, s, f, cast(lim), *map(cast, x)) for q, i, s, f, lim, x in rows], schema)
    cell = F.floor(F.col("q0") / width)
    points = points.withColumn("cell", F.explode(F.array(cell - 1, cell, cell + 1)))
    points = F.broadcast(points) if 3 * len(rows) <= MOST_BROADCAST else points
    near = feature_d2(spec, [F.col(n) for n in spec.names], [F.col(f"q{n}") for n in range(spec.size)])
    hits = index.withColumn("cell", F.floor(F.col("f0") / width)).join(points, "cell").where(F.col("factor") * near <= F.col("lim"))
    return hits.select("qid", "i", "sid", F.col(key).alias("at"), "shift", near.alias("near"), "lim")


#: How a query's windows are put into boxes: a number of equal runs, ``("points", m)`` for m windows each, or
#: ``("greedy", e)`` for runs that grow while the estimated cost falls at a tolerance e.
Boxing = int | tuple[str, float]


def _bounds_of(spec: FeatureSpec, rows: list, boxing: Boxing) -> list[tuple[str, int, int, float, np.ndarray, np.ndarray, list]]:
    """Boxes over each query's windows, with the member rows. Axes are scaled by the query's own windows."""
    from undertow.operators.boxes import fixed_ends, greedy_ends, query_runs

    by: dict[str, list] = {}
    for r in rows:
        by.setdefault(r[0], []).append(r)
    out = []
    for qid, mine in by.items():
        points = np.array([r[5] for r in mine], float)
        if isinstance(boxing, int):
            ends = query_runs(len(mine), boxing)
        elif boxing[0] == "points":
            ends = fixed_ends(len(mine), int(boxing[1]))
        elif boxing[0] == "greedy":
            ends = greedy_ends(points, boxing[1], points.min(0), points.max(0))
        else:
            raise ValueError(f"no boxing {boxing}")
        for b, (lo, hi) in enumerate(zip([0, *ends[:-1]], ends, strict=True)):
            pts = np.array([r[5] for r in mine[lo:hi]])
            out.append((qid, b, mine[0][3], mine[0][4], pts.min(0), pts.max(0), mine[lo:hi]))
    return out


def _scan_bounds(spec: FeatureSpec, made: list) -> Column:
    """Bounds on the index columns outside which no box reaches: one range on each axis for each box, or for each group
    of neighbouring boxes where there are more than ``MOST_BOUNDS``."""
    grown = []
    for _, _, factor, limit, lo, hi, _ in made:
        r = np.array([_axis_radius(spec, factor, limit, n) for n in range(spec.size)])
        grown.append((np.asarray(lo, float) - r, np.asarray(hi, float) + r))
    if not grown:
        return F.lit(False)
    each = -(-len(grown) // MOST_BOUNDS)
    ranges = [(np.min([g[0] for g in grown[i : i + each]], axis=0), np.max([g[1] for g in grown[i : i + each]], axis=0)) for i in range(0, len(grown), each)]
    bound = (lambda v, up: int(np.ceil(v) if up else np.floor(v))) if spec.exact else (lambda v, up: float(v))
    boxes = [reduce(and_, [F.col(n).between(bound(a, False), bound(b, True)) for n, a, b in zip(spec.names, lo, hi, strict=True)]) for lo, hi in ranges]
    return reduce(or_, boxes)


def probe_boxes(index: DataFrame, spec: FeatureSpec, queries: QuerySet, boxes: Boxing = 1, key: str = "dw_off", most_norm: float = 0.0) -> tuple[DataFrame, DataFrame]:
    """Two DataFrames for a point index: ``qid, box_id, sid, at, f*`` (points within reach of a query's box) and the
    candidates among them after index-level filtering, as ``probe_points`` gives them.

    The boxes' bounds are literals that the scan can use to skip row groups; the filter then compares each hit
    with its box's member points and needs no data.
    """
    spark = index.sparkSession
    rows = _probe_rows(spec, queries, "ddm", most_norm)
    made = _bounds_of(spec, rows, boxes)
    cast = int if spec.exact else float
    scan = _scan_bounds(spec, made)
    box_rows = [(q, b, f, cast(lim), *map(cast, lo), *map(cast, hi)) for q, b, f, lim, lo, hi, _ in made]
    schema = f"qid string, box_id int, factor bigint, lim {spec.type}, " + ", ".join(f"{s}{n} {spec.type}" for s in ("lo", "hi") for n in range(spec.size))
    bounds = spark.createDataFrame(box_rows, schema)
    gap = box_d2(spec, [F.col(n) for n in spec.names], [F.col(f"lo{n}") for n in range(spec.size)], [F.col(f"hi{n}") for n in range(spec.size)])
    bounds = F.broadcast(bounds) if len(box_rows) <= MOST_BROADCAST else bounds
    hits = index.where(scan).join(bounds, F.col("factor") * gap <= F.col("lim")).select("qid", "box_id", "sid", F.col(key).alias("at"), *spec.names)
    member_schema = f"qid string, box_id int, i int, shift bigint, factor bigint, lim {spec.type}, " + ", ".join(f"q{n} {spec.type}" for n in range(spec.size))
    members = spark.createDataFrame([(q, b, i, s, f, cast(lim), *map(cast, x)) for q, b, _, _, _, _, mine in made for _, i, s, f, lim, x in mine], member_schema)
    return hits, index_level_filter(hits, members, spec)


def index_level_filter(hits: DataFrame, members: DataFrame, spec: FeatureSpec) -> DataFrame:
    """Of each box hit the (point, member window) pairs within reach."""
    members = F.broadcast(members) if members.count() <= MOST_BROADCAST else members
    near = feature_d2(spec, [F.col(n) for n in spec.names], [F.col(f"q{n}") for n in range(spec.size)])
    found = hits.join(members, ["qid", "box_id"]).where(F.col("factor") * near <= F.col("lim"))
    return found.select("qid", "i", "sid", "at", "shift", near.alias("near"), "lim")


def to_candidates(hits: DataFrame, seqs_lengths: DataFrame, queries: QuerySet, per_offset: FeatureSpec | None = None) -> DataFrame:
    """``qid, sid, off, i, at``: hits as slices, without those that would begin or end outside their sequence.

    ``per_offset`` (a Haar map, disjoint-data matcher only) divides the tolerance by the number of whole windows
    that the slice at this offset holds, one more than the least at some offsets, and so keeps fewer.
    """
    spark = hits.sparkSession
    c = hits.withColumn("off", F.col("at") - F.col("shift")).join(F.broadcast(queries.lengths(spark)), "qid").join(seqs_lengths, "sid")
    c = c.where((F.col("off") >= 1) & (F.col("off") + F.col("l") - 1 <= F.col("n")))
    if per_offset is not None:
        if not per_offset.exact:
            raise ValueError("counts by offset need whole-number features")
        w = per_offset.w
        held = F.floor((F.col("off") + F.col("l") - 1) / w) - F.floor((F.col("off") + w - 2) / w)
        c = c.where(held * F.col("near") <= F.col("lim"))
    return c.select("qid", "sid", "off", "i", "at")


def probe_data_boxes(box_index: DataFrame, spec: FeatureSpec, queries: QuerySet, most_norm: float = 0.0) -> DataFrame:
    """``qid, i, shift, sid, start_off, end_off``: data boxes within reach of a query's disjoint windows. The
    windows of the stated queries, a few each, are held against every box."""
    spark = box_index.sparkSession
    rows = _probe_rows(spec, queries, "sdm", most_norm)
    cast = int if spec.exact else float
    schema = f"qid string, i int, shift bigint, factor bigint, lim {spec.type}, " + ", ".join(f"q{n} {spec.type}" for n in range(spec.size))
    points = spark.createDataFrame([(q, i, s, f, cast(lim), *map(cast, x)) for q, i, s, f, lim, x in rows], schema)
    gap = box_d2(spec, [F.col(f"q{n}") for n in range(spec.size)], [F.col(f"lo{n}") for n in range(spec.size)], [F.col(f"hi{n}") for n in range(spec.size)])
    points = F.broadcast(points) if len(rows) <= MOST_BROADCAST else points
    return box_index.join(points, F.col("factor") * gap <= F.col("lim")).select("qid", "i", "shift", "sid", "start_off", "end_off")


def expand_boxes(hits: DataFrame) -> DataFrame:
    """Every window of the boxes that were hit: ``qid, i, sid, at, shift``."""
    return hits.select("qid", "i", "sid", F.explode(F.sequence("start_off", "end_off")).alias("at"), "shift")


def distinct_candidates(cands: DataFrame) -> DataFrame:
    return cands.select("qid", "sid", "off").distinct()


def verify(cands: DataFrame, seqs: Sequences, queries: QuerySet, value: str = "iv", early: bool = False, join: str | None = None) -> DataFrame:
    """``qid, sid, off, d2``: the candidates whose exact squared distance is within the query's tolerance.

    Candidates are gathered by the chunk that they begin in (a chunk has a bounded number of slices); one pass over a
    chunk's array serves all its candidates. Of a ``Store`` the distinct chunks with candidates are found first:
    up to ``MOST_KEYS`` of them become literals of the scan, which then skips row groups without any; more are
    joined. ``early`` stops summing a slice once it exceeds the tolerance. ``join`` names the join of chunks and
    candidates where Spark should not choose: ``merge``, ``shuffle_hash`` or ``broadcast``.
    """
    at = F.floor((F.col("off") - 1) / CHUNK)
    grouped = distinct_candidates(cands).groupBy("sid", at.alias("chunk_no")).agg(F.collect_list(F.struct("qid", "off")).alias("c"))
    data = chunks(seqs, queries.longest - 1, CHUNK, value)
    if isinstance(seqs, Store):
        grouped = materialise(grouped, "candidates")
        keys = grouped.select("sid", "chunk_no").limit(MOST_KEYS + 1).collect()
        if len(keys) <= MOST_KEYS:
            data = data.where(F.col("chunk_no").isin([k for _, k in keys]) & F.col("sid").isin([s for s, _ in keys]))
    joined = data.join(grouped.hint(join) if join else grouped, ["sid", "chunk_no"])
    kind = value_type(seqs, value)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for i in range(b.num_rows):
                sid, start = b["sid"][i].as_py(), b["start_pos"][i].as_py()
                values = b["values"][i].values.to_numpy(zero_copy_only=False)
                c = b["c"][i].values
                qids, offs = c.field("qid").to_numpy(zero_copy_only=False), c.field("off").to_numpy()
                of = None
                for qid in np.unique(qids):
                    q, mine = queries.values[qid], offs[qids == qid]
                    if len(mine) >= MANY and len(q) >= LEAST_FOURIER and not early and values.dtype.kind == "i":
                        of = of or distances_in(values)
                        d2 = of(q, len(values) - len(q) + 1)[mine - start]
                        ok = d2 <= queries.eps2[qid]
                        n = int(ok.sum())
                        if n:
                            yield pa.RecordBatch.from_arrays([pa.array([qid] * n), pa.array([sid] * n), pa.array(mine[ok]), pa.array(d2[ok])], ["qid", "sid", "off", "d2"])
                        continue
                    views = np.lib.stride_tricks.sliding_window_view(values, len(q))
                    for j in range(0, len(mine), 1024):
                        part = mine[j : j + 1024]
                        d2 = _squared(views[part - start], q, queries.eps2[qid] if early else None)
                        ok = d2 <= queries.eps2[qid]
                        n = int(ok.sum())
                        if n:
                            yield pa.RecordBatch.from_arrays([pa.array([qid] * n), pa.array([sid] * n), pa.array(part[ok]), pa.array(d2[ok])], ["qid", "sid", "off", "d2"])

    return joined.select("sid", "start_pos", "values", "c").mapInArrow(run, f"qid string, sid string, off bigint, d2 {kind}")


def chunk_matches(values: np.ndarray, wanted: dict[str, np.ndarray], queries: QuerySet) -> Iterator[tuple[str, np.ndarray, np.ndarray]]:
    """Of the slices of ``values`` that begin at the ``wanted`` places of each query, those within its tolerance: ``qid``,
    places and squared distances. Queries with the same entries share what is computed for many slices."""
    of, known = None, {}
    for qid, at in wanted.items():
        q = queries.values[qid]
        if len(at) >= MANY and len(q) >= LEAST_FOURIER and values.dtype.kind == "i":
            key = q.tobytes()
            if key not in known:
                of = of or distances_in(values)
                known[key] = of(q, len(values) - len(q) + 1)
            d2 = known[key][at]
        else:
            views = np.lib.stride_tricks.sliding_window_view(values, len(q))
            d2 = np.concatenate([_squared(views[at[j : j + 1024]], q, None) for j in range(0, len(at), 1024)])
        ok = d2 <= queries.eps2[qid]
        if ok.any():
            yield qid, at[ok], d2[ok]


def _squared(slices: np.ndarray, q: np.ndarray, stop: float | None) -> np.ndarray:
    if stop is None:
        diff = slices - q
        return (diff * diff).sum(1)
    total = np.zeros(len(slices), q.dtype)
    alive = np.arange(len(slices))
    for a in range(0, len(q), 64):
        diff = slices[alive, a : a + 64] - q[a : a + 64]
        total[alive] += (diff * diff).sum(1)
        alive = alive[total[alive] <= stop]
    return total


def sliding_products(x: np.ndarray, q: np.ndarray, n: int, known: dict | None = None) -> np.ndarray:
    """The inner products of ``q`` with the first ``n`` slices of ``x``. Those of whole numbers are exact: they come from a
    Fourier transform where a bound on its error is below a quarter, so that rounding settles them. ``known`` keeps the
    transform of ``x`` for other queries."""
    size = -(-len(x) // 1024) * 1024
    if x.dtype.kind == "i" and len(q) >= LEAST_FOURIER and n >= LEAST_FOURIER:
        known = {} if known is None else known
        if not known:
            a = x.astype(float)
            known["norm"], known["x"] = np.linalg.norm(a), np.fft.rfft(a, size)
        b = q.astype(float)
        # Three transforms and a product, each off by a few roundings a level at most.
        if 32 * np.log2(size) * np.finfo(float).eps * known["norm"] * np.linalg.norm(b) < 0.25:
            return np.rint(np.fft.irfft(known["x"] * np.conj(np.fft.rfft(b, size)), size)[:n]).astype(np.int64)
    return np.correlate(x[: n + len(q) - 1], q)


def distances_in(values: np.ndarray) -> Callable[[np.ndarray, int], np.ndarray]:
    """A function that gives the squared distances of a query to the first so many slices of ``values``."""
    # Whole numbers from near zero keep the products small; distances stay what they are.
    shift = values[0] if values.dtype.kind == "i" else 0
    x, known = values - shift, {}
    squares = np.concatenate([[0], np.cumsum(x * x)])

    def of(q: np.ndarray, n: int) -> np.ndarray:
        y = q - shift
        return squares[len(q) : len(q) + n] - squares[:n] - 2 * sliding_products(x, y, n, known) + (y * y).sum()

    return of


def chunk_distances(batch: pa.RecordBatch, queries: QuerySet) -> Iterator[tuple[str, int, str, np.ndarray]]:
    """``sid``, the first slice's place, ``qid`` and the squared distances of all slices of each chunk to each query."""
    for i in range(batch.num_rows):
        sid, start, own = batch["sid"][i].as_py(), batch["start_pos"][i].as_py(), batch["own"][i].as_py()
        values = batch["values"][i].values.to_numpy(zero_copy_only=False)
        if not len(values):
            continue
        of = distances_in(values)
        for qid, q in queries.values.items():
            n = min(own, len(values) - len(q) + 1)
            if n > 0:
                yield sid, start, qid, of(q, n)


def scan_distances(seqs: Sequences, queries: QuerySet, within: bool = True, nearest: int | None = None, value: str = "iv") -> DataFrame:
    """The exact scan: ``qid, sid, off, d2`` of all slices within each query's tolerance, or of all slices
    (``within`` False), or of each chunk's ``nearest`` slices for each query."""
    kind = value_type(seqs, value)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for sid, start, qid, d2 in chunk_distances(b, queries):
                at = np.nonzero(d2 <= queries.eps2[qid])[0] if within else np.arange(len(d2))
                if nearest is not None:
                    at = at[np.lexsort((at, d2[at]))[:nearest]]
                if len(at):
                    yield pa.RecordBatch.from_arrays([pa.array([qid] * len(at)), pa.array([sid] * len(at)), pa.array(start + at), pa.array(d2[at])], ["qid", "sid", "off", "d2"])

    return chunks(seqs, queries.longest - 1, CHUNK, value).select("sid", "start_pos", "own", "values").mapInArrow(run, f"qid string, sid string, off bigint, d2 {kind}")


def match_scan(seqs: Sequences, queries: QuerySet, value: str = "iv") -> DataFrame:
    return scan_distances(seqs, queries, True, None, value)


def topk_scan(seqs: Sequences, queries: QuerySet, k: int) -> DataFrame:
    """Each query's ``k`` nearest slices; ties go to the smaller (sid, off). Chunks send k rows each."""
    from pyspark.sql import Window

    near = scan_distances(seqs, queries, False, k)
    order = Window.partitionBy("qid").orderBy("d2", "sid", "off")
    return near.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k)


def most_norm(seqs: Sequences, spec: FeatureSpec, queries: QuerySet, value: str = "iv") -> float:
    """A bound on the norm of any window of data or queries, for the slack; 0 where features are exact. A store has
    the largest absolute value; of entries it is one more aggregate."""
    if spec.exact:
        return 0.0
    data = seqs.most if isinstance(seqs, Store) else seqs.agg(F.max(F.abs(value).cast("double"))).first()[0] or 0.0
    own = max((float(np.abs(q).max()) for q in queries.values.values()), default=0.0)
    return max(data, own) * spec.w**0.5 * (1 + 1e-9)


def ddm_candidates(seqs: Sequences, index: DataFrame, queries: QuerySet, spec: FeatureSpec, boxes: Boxing | None = None, per_offset_p: bool = False) -> DataFrame:
    """Candidates of the disjoint-data matcher: point probes, or with ``boxes`` box probes with index-level filter;
    ``per_offset_p`` as ``per_offset`` of ``to_candidates``."""
    norm = most_norm(seqs, spec, queries)
    if boxes is None:
        hits = probe_points(index, spec, queries, "ddm", "dw_off", norm)
    else:
        hits = probe_boxes(index, spec, queries, boxes, "dw_off", norm)[1]
    return to_candidates(hits, lengths(seqs), queries, spec if per_offset_p else None)


def match_ddm(seqs: Sequences, index: DataFrame, queries: QuerySet, spec: FeatureSpec, boxes: Boxing | None = None, early: bool = False) -> DataFrame:
    return verify(ddm_candidates(seqs, index, queries, spec, boxes), seqs, queries, early=early)


def sdm_candidates(seqs: Sequences, index: DataFrame, queries: QuerySet, spec: FeatureSpec, store: str = "boxes") -> DataFrame:
    """Candidates of the sliding-data matcher from a box index or an index of all sliding points."""
    norm = most_norm(seqs, spec, queries)
    if store == "boxes":
        hits = expand_boxes(probe_data_boxes(index, spec, queries, norm))
    else:
        hits = probe_points(index, spec, queries, "sdm", "off", norm)
    return to_candidates(hits, lengths(seqs), queries)


def match_sdm(seqs: Sequences, index: DataFrame, queries: QuerySet, spec: FeatureSpec, store: str = "boxes") -> DataFrame:
    return verify(sdm_candidates(seqs, index, queries, spec, store), seqs, queries)


def exact_pieces(seqs: Sequences, queries: QuerySet, w: int) -> DataFrame:
    """``qid, sid, off``: slices of which one of the query's disjoint windows of ``w`` entries is within the window
    tolerance by its exact distance. The sliding-data matcher's candidates if features lost nothing."""
    spark = seqs.sparkSession
    values, eps2, places = {}, {}, []
    for qid, v in queries.values.items():
        p = pieces_sdm(len(v), w)
        for k in range(p):
            name = f"{qid}/{k}"
            values[name], eps2[name] = v[k * w : (k + 1) * w], queries.eps2[qid] / p
            places.append((name, qid, k + 1, k * w))
    named = F.broadcast(spark.createDataFrame(places, "piece string, qid string, i int, shift bigint"))  # a row for each piece
    hits = match_scan(seqs, QuerySet(values, eps2)).withColumnRenamed("qid", "piece").join(named, "piece")
    return distinct_candidates(to_candidates(hits.select("qid", "i", "sid", F.col("off").alias("at"), "shift"), lengths(seqs), queries))


def match_whole(vectors: DataFrame, queries: DataFrame, eps: float, spec: FeatureSpec, key: str, value: str) -> DataFrame:
    """``qid, key, d``: whole sequences within ``eps`` of each query of ``queries (qid, value)``, through feature
    points and the full tolerance. Points meet in cells of the first axis as wide as the tolerance; Spark broadcasts
    the queries while they are small."""
    from undertow.functions.columns import l2
    from undertow.operators.index import build_whole_index

    points = build_whole_index(vectors, spec, key, value)
    probes = build_whole_index(queries.withColumnRenamed(value, "__q"), spec, "qid", "__q").toDF("qid", *[f"q{i}" for i in range(spec.size)])
    near = feature_d2(spec, [F.col(n) for n in spec.names], [F.col(f"q{n}") for n in range(spec.size)])
    tolerance = (eps + 1e-6) ** 2 * spec.scale
    width = max(1e-9, (tolerance / spec.weights()[0]) ** 0.5 * (1 + 1e-9))
    cell = F.floor(F.col("q0") / width)
    probes = probes.withColumn("cell", F.explode(F.array(cell - 1, cell, cell + 1)))
    hits = points.withColumn("cell", F.floor(F.col("f0") / width)).join(probes, "cell").where(near <= tolerance).select("qid", key)
    full = hits.join(vectors.select(key, value), key).join(queries.select("qid", F.col(value).alias("__q")), "qid")
    double = lambda c: F.transform(c, lambda x: x.cast("double"))
    return full.withColumn("d", l2(double(F.col(value)), double(F.col("__q")))).where(F.col("d") <= eps).select("qid", key, "d")
