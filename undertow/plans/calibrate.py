"""Query sets drawn from the data, and tolerances that give a wanted selectivity."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import replace

import numpy as np
import pyarrow as pa
from pyspark.sql import functions as F

from undertow.operators.match import QuerySet, chunk_distances, scan_distances, topk_scan
from undertow.sources.chunks import CHUNK, Sequences, Store, chunks, entries_of, lengths, value_type

#: Ranks up to which each chunk's nearest slices settle a tolerance; beyond, distances are counted by value ranges.
TOP = 100
RANGES = 4096
#: Distances around a rank that are sent to the driver, and scans at most that narrow its stretch.
MOST_HELD = 20_000
MOST_PASSES = 12
#: No squared distance of whole numbers is larger.
MOST_WHOLE = 2**63 - 1


def query_offset(n: int, j: int, length: int) -> int:
    """Where the j-th of ten queries of ``length`` begins in a sequence with ``n`` slices of that length."""
    return 1 + (j * (n // 10) + 31 * length) % n


def draw_queries(seqs: Sequences, length: int, js: tuple[int, ...] = tuple(range(10)), sid: str | None = None) -> QuerySet:
    """Slices of the longest sequence (ties: the smallest sid), or of ``sid``; tolerances are 0 until set."""
    sizes = lengths(seqs)
    row = (sizes.where(F.col("sid") == sid) if sid is not None else sizes.orderBy(F.col("n").desc(), "sid")).first()
    n = row["n"] - length + 1
    starts = [(f"{length}-{j}", query_offset(n, j, length)) for j in js]
    offsets = seqs.sparkSession.createDataFrame(starts, "qid string, o bigint")
    inside = (F.col("pos") >= F.col("o")) & (F.col("pos") < F.col("o") + length)
    if isinstance(seqs, Store):  # only the chunks that hold a query are opened
        held = sorted({c for _, o in starts for c in range((o - 1) // seqs.size, (o + length - 2) // seqs.size + 1)})
        seqs = replace(seqs, chunks=seqs.chunks.where((F.col("sid") == row["sid"]) & F.col("chunk_no").isin(held)))
    mine = entries_of(seqs).where(F.col("sid") == row["sid"]).join(F.broadcast(offsets), inside)
    return QuerySet.collect(mine.select("qid", (F.col("pos") - F.col("o") + 1).alias("k"), "iv"), 0)


def slices(seqs: Sequences, length: int) -> int:
    """How many slices of ``length`` there are."""
    return lengths(seqs).agg(F.coalesce(F.sum(F.greatest(F.col("n") - length + 1, F.lit(0))), F.lit(0))).first()[0]


def rank_of(selectivity: float, n: int) -> int:
    """round(selectivity * n) with halves up, at least 1."""
    return max(1, int(selectivity * n + 0.5))


def exact_eps2(seqs: Sequences, queries: QuerySet, selectivity: float) -> QuerySet:
    """The queries with the exact k-th smallest squared distance each, k the selectivity's share of all slices."""
    return exact_eps2_many(seqs, queries, [selectivity])[0]


def exact_eps2_many(seqs: Sequences, queries: QuerySet, selectivities: list[float]) -> list[QuerySet]:
    length = queries.longest
    n = slices(seqs, length)
    ks = [rank_of(s, n) for s in selectivities]
    if max(ks) <= TOP:
        ranked = topk_scan(seqs, queries, max(ks))
        found = {(r["qid"], r["rank"]): r["d2"] for r in ranked.where(F.col("rank").isin(ks)).select("qid", "rank", "d2").collect()}
    else:
        found = _ranked(seqs, queries, ks)
    return [QuerySet(queries.values, {q: found[q, k] for q in queries.values}) for k in ks]


def _ranked(seqs: Sequences, queries: QuerySet, ks: list[int]) -> dict[tuple[str, int], int]:
    """The k-th smallest distances of each query, with no distance written or moved but those around the ranks.

    Scans count the distances in ``RANGES`` ranges of the stretch that holds a rank, until a stretch holds
    ``MOST_HELD`` distances at most or one value; its values are then counted one by one. Ranges are equal, but for
    the first of whole numbers, which grow by a ratio and so need no scan for the largest distance.
    """
    whole = value_type(seqs, "iv") == "bigint"
    data = chunks(seqs, queries.longest - 1, CHUNK).select("sid", "start_pos", "own", "values")
    kind = "bigint" if whole else "double"

    def ends(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            got = [(qid, d2.min(), d2.max()) for _, _, qid, d2 in chunk_distances(b, queries)]
            yield pa.RecordBatch.from_arrays([pa.array([g[i] for g in got], t) for i, t in enumerate((pa.string(), *[pa.float64()] * 2))], ["qid", "lo", "hi"])

    if whole:
        span = dict.fromkeys(queries.values, (0, MOST_WHOLE))
    else:
        span = {r["qid"]: (r["lo"], r["hi"]) for r in data.mapInArrow(ends, "qid string, lo double, hi double").groupBy("qid").agg(F.min("lo").alias("lo"), F.max("hi").alias("hi")).collect()}
    total = slices(seqs, queries.longest)
    # For each rank the stretch that holds it, ends included, how many are below, and how many inside.
    held = {(q, k): (*span[q], 0, total) for q in queries.values for k in ks}
    for _ in range(MOST_PASSES):
        wide = {key: h for key, h in held.items() if h[3] > MOST_HELD and h[0] < h[1]}
        if not wide:
            break
        stretches = sorted({(q, *h[:2]) for (q, _), h in wide.items()})
        edges = {x: _edges(x[1], x[2], whole) for x in stretches}

        def count(batches: Iterator[pa.RecordBatch], stretches=stretches, edges=edges) -> Iterator[pa.RecordBatch]:
            sums = [np.zeros(len(edges[x]), np.int64) for x in stretches]
            for b in batches:
                for _, _, qid, d2 in chunk_distances(b, queries):
                    for x, mine in zip(stretches, sums, strict=True):
                        if x[0] == qid:
                            inside = d2[(d2 >= x[1]) & (d2 <= x[2])]
                            mine += np.bincount(np.searchsorted(edges[x], inside, "right") - 1, minlength=len(mine))
            for i, mine in enumerate(sums):
                at = np.nonzero(mine)[0]
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(at), i)), pa.array(at), pa.array(mine[at])], ["stretch", "part", "n"])

        rows = data.mapInArrow(count, "stretch bigint, part bigint, n bigint").groupBy("stretch", "part").agg(F.sum("n").alias("n")).collect()
        counts = {x: np.zeros(len(edges[x]), np.int64) for x in stretches}
        for i, part, n in rows:
            counts[stretches[i]][part] = n
        for (q, k), (lo, hi, below, _) in wide.items():
            e, sums = edges[q, lo, hi], np.cumsum(counts[q, lo, hi])
            part = int(np.searchsorted(sums, k - below))
            top = hi if part + 1 == len(e) else e[part + 1] - 1 if whole else np.nextafter(e[part + 1], -np.inf)
            held[q, k] = (e[part].item(), int(top) if whole else float(top), below + int(sums[part - 1] if part else 0), int(counts[q, lo, hi][part]))
    open_ = sorted({(q, *h[:2]) for (q, _), h in held.items() if h[0] < h[1]})

    def inside(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for _, _, qid, d2 in chunk_distances(b, queries):
                for i, (q, lo, hi) in enumerate(open_):
                    if q == qid and len(mine := d2[(d2 >= lo) & (d2 <= hi)]):
                        yield pa.RecordBatch.from_arrays([pa.array(np.full(len(mine), i)), pa.array(mine)], ["stretch", "d2"])

    values: dict[tuple, list] = {x: [] for x in open_}
    if open_:
        for i, d2, n in data.mapInArrow(inside, f"stretch bigint, d2 {kind}").groupBy("stretch", "d2").agg(F.count("*").alias("n")).collect():
            values[open_[i]].append((d2, n))
    out = {}
    for (q, k), (lo, hi, below, _) in held.items():
        for d2, n in sorted(values.get((q, lo, hi), [(lo, total)])):
            below += n
            if below >= k:
                out[q, k] = d2
                break
    return out


def _edges(lo: float, hi: float, whole: bool) -> np.ndarray:
    """The lower ends of at most ``RANGES`` ranges from ``lo`` to ``hi``, both included."""
    if whole and lo == 0 and hi > RANGES:
        return np.unique(np.append(0, np.geomspace(1, hi, RANGES)[:-1].astype(np.int64)))
    if whole:
        return np.arange(lo, hi + 1, -(-(hi + 1 - lo) // RANGES), dtype=np.int64)
    return np.unique(np.linspace(lo, hi, RANGES + 1)[:-1])


def sampled_eps2(seqs: Sequences, queries: QuerySet, selectivity: float, accuracy: int = 10_000) -> QuerySet:
    """Tolerances from an approximate quantile of the scan's distances, for data too large to rank; its rank is off
    by 1/accuracy at most."""
    rows = scan_distances(seqs, queries, False).groupBy("qid").agg(F.percentile_approx("d2", float(selectivity), accuracy).alias("d2")).collect()
    return QuerySet(queries.values, {r["qid"]: r["d2"] for r in rows})
