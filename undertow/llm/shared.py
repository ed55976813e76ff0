"""What several operators of this subpackage need: workers' memories and graph components."""

from __future__ import annotations

import ctypes
import gc
import sys
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from undertow.session import freed, materialise, new_path, shared_dir  # noqa: F401

#: ASCII white space; everything else belongs to a word.
SPACE = r"\x20\x09-\x0D"
WORD = rf"[^{SPACE}]+"


#: Rows and bytes of text that a Python worker turns into strings at a time.
ROWS = 1000
BYTES = 4 << 20
#: Rows of a few numbers that are broadcast; more are joined by a shuffle.
MOST_BROADCAST = 200_000

_memories: dict[str, Callable[[], None]] = {}


def only(name: str, forget: Callable[[], None]) -> None:
    """To be called where an operator begins in a Python worker: what other operators remember there is forgotten and
    given back to the system, so a worker that serves one after another holds one memory at a time."""
    others = [x for x in _memories if x != name]
    for other in others:
        _memories.pop(other)()
    if others:
        release()
    _memories[name] = forget


def release() -> None:
    """Gives memory that was freed back to the system, where the C library can."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    if sys.platform == "linux":
        trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
        if trim is not None:
            trim(0)


def sliced(batches: Iterator[pa.RecordBatch], column: str = "text", rows: int = ROWS, most: int = BYTES) -> Iterator[pa.RecordBatch]:
    """``batches`` in pieces of at most ``rows`` rows and about ``most`` bytes of ``column``, one row at least.
    What a worker has freed by the end goes back to the system, as the worker may then wait through whole stages."""
    for batch in batches:
        ends = np.cumsum(pc.fill_null(pc.binary_length(batch[column]), 0).to_numpy(zero_copy_only=False), dtype=np.int64)
        at = 0
        while at < batch.num_rows:
            limit = most + (int(ends[at - 1]) if at else 0)
            stop = min(at + rows, max(at + 1, int(np.searchsorted(ends, limit, "right"))))
            yield batch.slice(at, stop - at)
            at = stop
        del batch
    release()


def unused(df: DataFrame, name: str) -> str:
    """``name``, lengthened until no column of ``df`` has it."""
    taken = {c.lower() for c in df.columns}
    while name.lower() in taken:
        name += "_"
    return name


def small(df: DataFrame, most: int = MOST_BROADCAST) -> DataFrame:
    """A written ``df`` of few columns, with the hint to broadcast it if it has at most ``most`` rows."""
    return F.broadcast(df) if df.limit(most + 1).count() <= most else df


def spread(df: DataFrame) -> DataFrame:
    """``df`` dealt evenly when its files are fewer than the partitions that a shuffle would have."""
    n = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return df.repartition(n) if df.rdd.getNumPartitions() < n else df


def smallest_reachable(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For every end of the edges (a, b): itself and the smallest value in its component."""
    ids, at = np.unique(np.concatenate([a, b]), return_inverse=True)
    x, y, parent = at[: len(a)], at[len(a) :], np.arange(len(ids))
    while True:
        px, py = parent[x], parent[y]
        low, high = np.minimum(px, py), np.maximum(px, py)
        if np.array_equal(low, high):
            return ids, ids[parent]
        np.minimum.at(parent, high, low)
        while not np.array_equal(up := parent[parent], parent):
            parent = up


def _solve(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    tables = [b for b in batches if b.num_rows]
    if tables:
        a = np.concatenate([b["a"].to_numpy() for b in tables])
        b = np.concatenate([b["b"].to_numpy() for b in tables])
        node, root = smallest_reachable(a, b)
        for i in range(0, len(node), 50_000):
            yield pa.RecordBatch.from_arrays([pa.array(node[i : i + 50_000]), pa.array(root[i : i + 50_000])], ["node", "root"])


def components(edges: DataFrame, one_task_edges: int = 500_000) -> DataFrame:
    """``edges (a bigint, b bigint)`` -> ``(node, root)``: the smallest node reachable from each end of an edge.

    Loops, repeats and nulls are ignored; a node without an edge is absent. The edges are written and counted:
    up to ``one_task_edges`` of them (16 bytes each) are solved in one task. More are solved by rounds of
    large-star and small-star rewriting, in which every step is an aggregate or an equi-join whose sides are
    written first, so that Spark can split a hub's rows.
    """
    e = edges.where("a <> b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()
    e = materialise(e, "edges")
    if e.count() <= one_task_edges:
        return e.coalesce(1).mapInArrow(_solve, "node bigint, root bigint")
    e = e.select(F.col("b").alias("u"), F.col("a").alias("v"))
    before = None
    while True:
        both = e.union(e.select("v", "u")).toDF("u", "v")
        low = materialise(both.groupBy("u").agg(F.least(F.min("v"), F.first("u")).alias("m")), "star")
        large = both.join(low, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        large = materialise(large, "star")
        low = materialise(large.groupBy("u").agg(F.min("v").alias("m")), "star")
        small = large.join(low, "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
        e = materialise(small.union(low).toDF("u", "v").distinct(), "star")
        now = e.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if now == before:
            roots = e.select(F.col("v").alias("node"), F.col("v").alias("root")).distinct()
            return e.toDF("node", "root").union(roots)
        before = now
