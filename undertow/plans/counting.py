"""What the candidates of a query set cost, counted where they lie: raw and distinct slices and data pages, by blocks of
positions. Candidates are told from an index as the matchers tell them, but none leaves its block as a row."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from undertow.functions.features import FeatureSpec
from undertow.operators.match import QuerySet, _axis_radius, _limit, _probe_rows, most_norm, pieces_of
from undertow.sources.chunks import Sequences, lengths

#: Entries of 8 bytes on a page of 4096.
ENTRIES_A_PAGE = 512
#: Positions of a block, whole pages.
BLOCK = 1 << 16
SCHEMA = "qid string, raw bigint, slices bigint, pages bigint"

#: A query's windows: its length, their shifts and points, and the (qid, factor, limit) at which they are probed.
Probe = tuple[int, np.ndarray, np.ndarray, list[tuple[str, int, float]]]


def probes_of(queries: QuerySet, spec: FeatureSpec, method: str, norm: float) -> list[Probe]:
    """Queries with the same entries share their windows and differ in their limits."""
    same: dict[bytes, list[str]] = {}
    for qid, v in queries.values.items():
        same.setdefault(v.tobytes(), []).append(qid)
    out = []
    for qids in same.values():
        length = len(queries.values[qids[0]])
        rows = _probe_rows(spec, queries.only(qids[:1]), method, norm)
        limits = [(q, *_limit(spec, queries.eps2[q], pieces_of(length, spec.w, method), norm)) for q in qids]
        out.append((length, np.array([r[2] for r in rows]), np.array([r[5] for r in rows]), limits))
    return out


def _near(spec: FeatureSpec, gaps: list[np.ndarray], factor: int) -> np.ndarray:
    """The scaled squared distance from its axes, summed in the order of ``feature_d2`` and ``box_d2``."""
    if spec.exact and factor * sum(w * float(np.abs(g).max(initial=0)) ** 2 for w, g in zip(spec.weights(), gaps, strict=True)) >= 2.0**62:
        raise OverflowError("squared distances of these features do not fit 64 bits")
    total = 0
    for w, g in zip(spec.weights(), gaps, strict=True):
        total = total + w * g * g
    return total


class _Marks:
    """Candidate slices that begin in a block, or before it and reach into it."""

    def __init__(self, start: int, block: int, length: int, n: int) -> None:
        self.start, self.block, self.length, self.first = start, block, length, start - length + 1
        self.low, self.high = max(1, self.first), min(start + block - 1, n - length + 1)

    def told(self, marked: np.ndarray) -> tuple[int, int]:
        """Distinct slices that begin in the block, and pages of the block that a marked slice reaches."""
        sums = np.concatenate([[0], np.cumsum(marked)])
        page = np.arange(0, self.block, ENTRIES_A_PAGE)  # a slice reaches it from length - 1 entries before it on
        return int(sums[-1] - sums[self.length - 1]), int((sums[page + self.length - 1 + ENTRIES_A_PAGE] > sums[page]).sum())


def point_hits(spec: FeatureSpec, probe: Probe, at: np.ndarray, points: np.ndarray, low: int, high: int, boxes: list | None = None) -> list[tuple[str, np.ndarray]]:
    """The slices from ``low`` to ``high`` that each query's hits stand for, one for each hit. With ``boxes``, ends and window
    numbers of each, only points within reach of a box meet its windows."""
    _, shifts, windows, limits = probe
    # Pairs too far apart on the first axis alone are left out before the exact test.
    reach = max(_axis_radius(spec, factor, limit, 0) for _, factor, limit in limits)
    off = at[:, None] - shifts[None, :]
    close = np.abs(points[:, None, 0].astype(float) - windows[None, :, 0]) <= reach
    if boxes is not None:
        for lo, hi, inside in boxes:
            near = _near(spec, _gaps(points, lo[None, :], hi[None, :]), limits[0][1])[0]
            apart = np.all([factor * near > limit for _, factor, limit in limits], axis=0)
            close[np.ix_(apart, inside)] = False
    point, window = np.nonzero(close & (off >= low) & (off <= high))
    off = off[point, window]
    near = _near(spec, [points[point, a] - windows[window, a] for a in range(spec.size)], limits[0][1])
    return [(qid, off[factor * near <= limit]) for qid, factor, limit in limits]


def _of_points(spec: FeatureSpec, probe: Probe, at: np.ndarray, points: np.ndarray, marks: _Marks) -> list[tuple[str, int, int, int]]:
    out = []
    for qid, hit in point_hits(spec, probe, at, points, marks.low, marks.high):
        if len(hit):
            marked = np.zeros(marks.block + probe[0] - 1, bool)
            marked[hit - marks.first] = True
            out.append((qid, int((hit >= marks.start).sum()), *marks.told(marked)))
    return out


def _gaps(windows: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> list[np.ndarray]:
    """How far each window's point is from each box on each axis, 0 inside."""
    zero = lo.dtype.type(0)
    return [np.maximum(np.maximum(windows[None, :, a] - hi[:, None, a], lo[:, None, a] - windows[None, :, a]), zero) for a in range(windows.shape[1])]


def nodes_reached(spec: FeatureSpec, probes: list[Probe], lo: np.ndarray, hi: np.ndarray, most: int = 1024) -> list[tuple[str, int]]:
    """How many of the boxes each query's nearest window reaches."""
    out = []
    for _, _, windows, limits in probes:
        nearest = [_near(spec, _gaps(windows, lo[i : i + most], hi[i : i + most]), limits[0][1]).min(1) for i in range(0, len(lo), most)]
        nearest = np.concatenate(nearest)
        out += [(qid, int((factor * nearest <= limit).sum())) for qid, factor, limit in limits]
    return [x for x in out if x[1]]


def box_runs(spec: FeatureSpec, probe: Probe, first: np.ndarray, last: np.ndarray, lo: np.ndarray, hi: np.ndarray, low: int, high: int) -> list[tuple[str, np.ndarray, np.ndarray]]:
    """First and last slice, from ``low`` to ``high``, of the runs that each query's hits stand for."""
    _, shifts, windows, limits = probe
    near = _near(spec, _gaps(windows, lo, hi), limits[0][1])
    begin = np.maximum(first[:, None] - shifts[None, :], low)
    end = np.minimum(last[:, None] - shifts[None, :], high)
    hits = [(qid, (factor * near <= limit) & (begin <= end)) for qid, factor, limit in limits]
    return [(qid, begin[hit], end[hit]) for qid, hit in hits]


def _of_boxes(spec: FeatureSpec, probe: Probe, first: np.ndarray, last: np.ndarray, lo: np.ndarray, hi: np.ndarray, marks: _Marks) -> list[tuple[str, int, int, int]]:
    out = []
    for qid, b, e in box_runs(spec, probe, first, last, lo, hi, marks.low, marks.high):
        if len(b):
            change = np.zeros(marks.block + probe[0], np.int64)
            np.add.at(change, b - marks.first, 1)
            np.add.at(change, e - marks.first + 1, -1)
            raw = np.maximum(e - np.maximum(b, marks.start) + 1, 0).sum()
            out.append((qid, int(raw), *marks.told(np.cumsum(change[:-1]) > 0)))
    return out


def block_costs(seqs: Sequences, index: DataFrame, queries: QuerySet, spec: FeatureSpec, method: str, block: int = BLOCK) -> DataFrame:
    """``qid, raw, slices, pages`` of the queries that have candidates: what ``candidate_counts`` and ``data_pages`` say of
    ``ddm_candidates`` (a point index, method ``ddm``) or ``sdm_candidates`` (boxes, method ``sdm``)."""
    probes, longest = probes_of(queries, spec, method, most_norm(seqs, spec, queries)), queries.longest
    begin, end = ("dw_off", "dw_off") if method == "ddm" else ("start_off", "end_off")
    sides = ["f"] if method == "ddm" else ["lo", "hi"]
    # A window lies in a slice that begins up to longest - w before it, and that reaches longest - 1 beyond its beginning.
    low = F.greatest(F.lit(0).cast("bigint"), F.floor((F.col(begin) - 1 - (longest - spec.w)) / block))
    high = F.least(F.floor((F.col(end) + longest - 2) / block), F.floor((F.col("n") - 1) / block))
    dealt = index.join(lengths(seqs), "sid").withColumn("block", F.explode(F.sequence(low, high)))

    def count(rows: pa.Table) -> pa.Table:
        col = {c: rows[c].to_numpy() for c in rows.column_names if c != "sid"}
        start, n = int(col["block"][0]) * block + 1, int(col["n"][0])
        axes = [np.stack([col[f"{s}{i}"] for i in range(spec.size)], 1) for s in sides]
        out = []
        for probe in probes:
            marks = _Marks(start, block, probe[0], n)
            out += _of_points(spec, probe, col[begin], *axes, marks) if method == "ddm" else _of_boxes(spec, probe, col[begin], col[end], *axes, marks)
        return pa.table([pa.array([r[i] for r in out], t) for i, t in enumerate((pa.string(), *[pa.int64()] * 3))], ["qid", "raw", "slices", "pages"])

    counted = dealt.select("sid", "block", "n", *dict.fromkeys((begin, end)), *[f"{s}{i}" for s in sides for i in range(spec.size)]).groupBy("sid", "block").applyInArrow(count, SCHEMA)
    return counted.groupBy("qid").agg(*[F.sum(c).alias(c) for c in ("raw", "slices", "pages")])
