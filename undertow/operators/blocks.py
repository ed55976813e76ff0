"""Matching where candidates never become rows: a chunk meets the index entries of the windows that its slices hold, marks
its candidates in an array for each query, and verifies them in place."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from undertow.functions.features import FeatureSpec
from undertow.operators.match import MOST_BROADCAST, Boxing, QuerySet, _bounds_of, _probe_rows, _scan_bounds, chunk_matches, most_norm
from undertow.plans.counting import Probe, box_runs, point_hits, probes_of
from undertow.sources.chunks import Store, chunks, value_type


def match_blocks(seqs: Store, index: DataFrame, queries: QuerySet, spec: FeatureSpec, method: str, boxes: Boxing | None = None) -> DataFrame:
    """``qid, sid, off, d2``: what ``match_ddm`` (a point index, method ``ddm``; ``boxes`` as there) or ``match_sdm`` (a box
    index, method ``sdm``) gives. Index entries are gathered by the chunks whose slices hold their windows."""
    norm, longest, size = most_norm(seqs, spec, queries), queries.longest, seqs.size
    probes = probes_of(queries, spec, method, norm)
    entries, boxed = index.count(), None
    if boxes is not None:
        # The widest of the tolerances that the same entries are asked for bounds the scan for all of them.
        widest = {queries.values[q].tobytes(): q for q in sorted(queries.values, key=lambda q: queries.eps2[q])}
        made = _bounds_of(spec, _probe_rows(spec, queries.only(list(widest.values())), "ddm", norm), boxes)
        index = index.where(_scan_bounds(spec, made))
        boxed = {}
        for qid, _, _, _, lo, hi, mine in made:
            boxed.setdefault(queries.values[qid].tobytes(), []).append((lo, hi, np.array([r[1] - 1 for r in mine])))
    begin, end, sides = ("dw_off", "dw_off", ["f"]) if method == "ddm" else ("start_off", "end_off", ["lo", "hi"])
    low = F.greatest(F.lit(0).cast("bigint"), F.floor((F.col(begin) - 1 - (longest - spec.w)) / size))
    names = [*dict.fromkeys((begin, end)), *[f"{s}{i}" for s in sides for i in range(spec.size)]]
    dealt = index.withColumn("chunk_no", F.explode(F.sequence(low, F.floor((F.col(end) - 1) / size))))
    # One collect_list of whole entries, so that all columns keep one order.
    held = dealt.groupBy("sid", "chunk_no").agg(F.collect_list(F.struct(*names)).alias("c"))
    held = held.select("sid", "chunk_no", *[F.col("c")[n].alias(n) for n in names])
    data = chunks(seqs, longest - 1, size, seqs.value).select("sid", "chunk_no", "start_pos", "own", "values")
    joined = data.join(F.broadcast(held) if 3 * entries <= MOST_BROADCAST else held, ["sid", "chunk_no"])

    def wanted(start: int, own: int, n: int, col: dict[str, np.ndarray]) -> dict[str, np.ndarray]:
        """Places from ``start`` on of the candidates among the chunk's slices."""
        out = {}
        axes = [np.stack([col[f"{s}{i}"] for i in range(spec.size)], 1) for s in sides]
        for probe in probes:
            first, last = start, min(start + own, start + n - probe[0] + 1) - 1
            if last < first:
                continue
            if method == "ddm":
                got = point_hits(spec, probe, col[begin], *axes, first, last, None if boxed is None else boxed[_entries(queries, probe)])
                out |= {qid: np.unique(off) - start for qid, off in got}
            else:
                for qid, b, e in box_runs(spec, probe, col[begin], col[end], *axes, first, last):
                    change = np.zeros(last - first + 2, np.int64)
                    np.add.at(change, b - first, 1)
                    np.add.at(change, e - first + 1, -1)
                    out[qid] = np.nonzero(np.cumsum(change[:-1]) > 0)[0]
        return out

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for i in range(b.num_rows):
                sid, start = b["sid"][i].as_py(), b["start_pos"][i].as_py()
                values = b["values"][i].values.to_numpy(zero_copy_only=False)
                marked = wanted(start, b["own"][i].as_py(), len(values), {n: b[n][i].values.to_numpy() for n in names})
                for qid, at, d2 in chunk_matches(values, {q: x for q, x in marked.items() if len(x)}, queries):
                    yield pa.RecordBatch.from_arrays([pa.array([qid] * len(at)), pa.array([sid] * len(at)), pa.array(start + at), pa.array(d2)], ["qid", "sid", "off", "d2"])

    return joined.select("sid", "start_pos", "own", "values", *names).mapInArrow(run, f"qid string, sid string, off bigint, d2 {value_type(seqs, seqs.value)}")


def _entries(queries: QuerySet, probe: Probe) -> bytes:
    return queries.values[probe[3][0][0]].tobytes()
