"""Costs and accuracy: candidates, false alarms and dismissals, simulated page accesses, storage, transforms."""

from __future__ import annotations

import time
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from undertow.functions.features import FeatureSpec
from undertow.operators.match import Boxing, QuerySet, _bounds_of, _probe_rows, distinct_candidates
from undertow.plans.counting import ENTRIES_A_PAGE, nodes_reached, probes_of
from undertow.sources.chunks import Sequences, lengths


def candidate_counts(cands: DataFrame, queries: QuerySet) -> DataFrame:
    """``qid, raw, distinct_slices`` for every query, none included."""
    counted = cands.groupBy("qid").agg(F.count("*").alias("raw"), F.countDistinct("sid", "off").alias("distinct_slices"))
    return queries.lengths(cands.sparkSession).select("qid").join(counted, "qid", "left").fillna(0)


def false_alarms(cands: DataFrame, matches: DataFrame) -> DataFrame:
    """Distinct candidates that are no match."""
    return distinct_candidates(cands).join(matches.select("qid", "sid", "off"), ["qid", "sid", "off"], "left_anti")


def false_dismissals(cands: DataFrame, scan: DataFrame) -> DataFrame:
    """Matches of the scan that are no candidate; empty if a method is right."""
    return scan.select("qid", "sid", "off").join(distinct_candidates(cands), ["qid", "sid", "off"], "left_anti")


def data_pages(cands: DataFrame, queries: QuerySet) -> DataFrame:
    """``qid, data_pages``: distinct pages that hold an entry of a candidate slice."""
    spans = distinct_candidates(cands).join(F.broadcast(queries.lengths(cands.sparkSession)), "qid")
    page = F.explode(F.sequence(F.floor((F.col("off") - 1) / ENTRIES_A_PAGE), F.floor((F.col("off") + F.col("l") - 2) / ENTRIES_A_PAGE)))
    return spans.select("qid", "sid", page.alias("page")).distinct().groupBy("qid").agg(F.count("*").alias("data_pages"))


def index_pages(nodes: DataFrame, spec: FeatureSpec, queries: QuerySet, method: str) -> DataFrame:
    """``qid, index_pages``: nodes of a packed tree that the query's probe windows reach, each counted once for a
    query. A node is reached if its box is within reach; as boxes nest, so are all above it."""
    probes = probes_of(queries, spec, method, 0.0)

    def reached(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for x in batches:
            lo, hi = (np.stack([x[f"{s}{i}"].to_numpy() for i in range(spec.size)], 1) for s in ("lo", "hi"))
            told = nodes_reached(spec, probes, lo, hi) if len(lo) else []
            yield pa.RecordBatch.from_arrays([pa.array([t[i] for t in told], kind) for i, kind in enumerate((pa.string(), pa.int64()))], ["qid", "n"])

    boxes = nodes.select(*[f"{s}{i}" for s in ("lo", "hi") for i in range(spec.size)])
    return boxes.mapInArrow(reached, "qid string, n bigint").groupBy("qid").agg(F.sum("n").alias("index_pages"))


def selectivity(matches: DataFrame, seqs: Sequences, queries: QuerySet) -> DataFrame:
    """``qid, matches, selectivity``: matches over all slices of the query's length."""
    found = queries.lengths(seqs.sparkSession).join(matches.groupBy("qid").agg(F.count("*").alias("matches")), "qid", "left").fillna(0)
    total = lengths(seqs).select(F.sum(F.greatest(F.col("n") - queries.longest + 1, F.lit(0))).alias("slices"))
    return found.crossJoin(total).select("qid", "matches", (F.col("matches") / F.col("slices")).alias("selectivity"))


def transform_counts(seqs: Sequences, w_ddm: int, w_sdm: int) -> DataFrame:
    """``ddm, sdm``: feature transforms that each method's index takes."""
    n = lengths(seqs)
    return n.agg(F.sum(F.floor(F.col("n") / w_ddm)).cast("bigint").alias("ddm"), F.sum(F.greatest(F.col("n") - w_sdm + 1, F.lit(0))).cast("bigint").alias("sdm"))


def probe_counts(spark: SparkSession, queries: QuerySet, ddm: FeatureSpec, sdm: FeatureSpec, boxes: Boxing = 1) -> DataFrame:
    """``qid, ddm_point, ddm_box, sdm``: range probes of each query by each method, counted as they are made."""
    by = {q: [0, 0, 0] for q in queries.values}
    mine = _probe_rows(ddm, queries, "ddm", 0.0)
    for k, rows in enumerate((mine, _bounds_of(ddm, mine, boxes), _probe_rows(sdm, queries, "sdm", 0.0))):
        for r in rows:
            by[r[0]][k] += 1
    return spark.createDataFrame([(q, *n) for q, n in by.items()], "qid string, ddm_point bigint, ddm_box bigint, sdm bigint")


def timed(action: Callable[[], DataFrame], repeats: int = 1) -> tuple[float, int]:
    """Median seconds to compute and count a DataFrame, and its rows."""
    taken, n = [], 0
    for _ in range(repeats):
        began = time.perf_counter()
        n = action().count()
        taken.append(time.perf_counter() - began)
    return sorted(taken)[len(taken) // 2], n


def degradation(ratio: Column) -> tuple[Column, Column]:
    """A ratio (baseline over proposed) in both ways of saying how much worse the proposed is: ``share_lost``, 1 less
    the ratio, and ``times_worse``, one over it."""
    return F.greatest(F.lit(0.0), 1 - ratio).alias("share_lost"), F.greatest(F.lit(1.0), 1 / ratio).alias("times_worse")


def files_bytes(df: DataFrame) -> int:
    """Bytes of the files that ``df`` is read from, in whatever store they are."""
    spark = df.sparkSession
    total = 0
    for name in df.inputFiles():
        path = spark._jvm.org.apache.hadoop.fs.Path(name)
        total += path.getFileSystem(spark._jsc.hadoopConfiguration()).getFileStatus(path).getLen()
    return total


def tightness(pairs: DataFrame, feature_distance: str = "fd", distance: str = "d") -> DataFrame:
    """Mean feature distance over true distance of pairs that differ."""
    return pairs.where(F.col(distance) > 0).agg(F.avg(F.col(feature_distance) / F.col(distance)).alias("tightness"))


def attribution(exact_windows: DataFrame, points: DataFrame, boxes: DataFrame, matches: DataFrame, queries: QuerySet) -> DataFrame:
    """False alarms by cause: ``qid, by_pieces, by_features, by_boxes``. The distinct candidates of exact windows
    are over the matches by the division into pieces, those of feature points over these by the feature map, those
    of boxes over these by storing boxes."""
    out = queries.lengths(matches.sparkSession).select("qid")
    names = ("matches", "windows", "points", "boxes")
    for name, df in zip(names, (matches, exact_windows, points, boxes), strict=True):
        out = out.join(distinct_candidates(df).groupBy("qid").agg(F.count("*").alias(name)), "qid", "left")
    out = out.fillna(0)
    return out.select("qid", (F.col("windows") - F.col("matches")).alias("by_pieces"), (F.col("points") - F.col("windows")).alias("by_features"), (F.col("boxes") - F.col("points")).alias("by_boxes"))
