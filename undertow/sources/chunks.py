"""Sequences as arrays: chunks of a bounded number of entries, each with the entries that follow it.

The key is (sid, chunk_no), so one endless sequence is spread as evenly as many short ones. A chunk's array holds
its own entries and a halo of the next ones, so a window or slice that begins in it can be read from it alone.
``write_chunks`` makes a ``Store``: the entries are shuffled once, and index builds, probes and verification read
what was written. Whatever takes ``seqs`` takes entries ``(sid, pos, value)`` or a ``Store``.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from undertow.session import freed, new_path

CHUNK = 4096
#: Entries behind a chunk's own that are written with it: slices of up to HALO + 1 entries are read from one chunk.
HALO = 1023
#: Chunks that a scan is told to read by literals; more are joined.
MOST_KEYS = 1000
GAPS = "positions of a sequence must run from 1 without gaps or repeats"


@dataclass(frozen=True)
class Store:
    """Written chunks (``sid, chunk_no, start_pos, own, values``, in the order of their key, so that bounds on it
    skip row groups), the sequences' lengths, and the largest absolute value."""

    chunks: DataFrame
    lengths: DataFrame
    most: float
    halo: int
    size: int
    value: str

    @property
    def sparkSession(self) -> SparkSession:  # noqa: N802  as DataFrame has it
        return self.chunks.sparkSession

    @property
    def entries(self) -> DataFrame:
        """The sequences as rows again."""
        own = F.posexplode(F.slice("values", F.lit(1), F.col("own"))).alias("i", self.value)
        return self.chunks.select("sid", "start_pos", own).select("sid", (F.col("start_pos") + F.col("i")).alias("pos"), self.value)


Sequences = DataFrame | Store


def write_chunks(seqs: DataFrame, path: str | None = None, halo: int = HALO, size: int = CHUNK, value: str = "iv") -> Store:
    """Writes ``seqs (sid, pos, value)`` and opens what was written."""
    spark = seqs.sparkSession
    path = path or new_path(spark, "chunks")
    with freed(spark):
        chunks(seqs, halo, size, value).sortWithinPartitions("sid", "chunk_no").write.parquet(f"{path}/chunks")
    written = spark.read.parquet(f"{path}/chunks")
    top = F.greatest(*[F.abs(end("values").cast("double")) for end in (F.array_min, F.array_max)])
    written.groupBy("sid").agg(F.sum("own").cast("bigint").alias("n"), F.max(top).alias("most")).write.parquet(f"{path}/lengths")
    spark.createDataFrame([(halo, size, value)], "halo int, size int, value string").coalesce(1).write.parquet(f"{path}/about")
    return open_chunks(spark, path)


def open_chunks(spark: SparkSession, path: str) -> Store:
    """What ``write_chunks`` wrote to ``path``."""
    about = spark.read.parquet(f"{path}/about").first()
    told = spark.read.parquet(f"{path}/lengths")
    return Store(spark.read.parquet(f"{path}/chunks"), told.select("sid", "n"), told.agg(F.max("most")).first()[0] or 0.0, *about)


def entries_of(seqs: Sequences) -> DataFrame:
    return seqs.entries if isinstance(seqs, Store) else seqs


def value_type(seqs: Sequences, value: str) -> str:
    """``double`` or ``bigint``."""
    kind = dict(seqs.chunks.dtypes)["values"] if isinstance(seqs, Store) else dict(seqs.dtypes)[value]
    return "double" if "double" in kind else "bigint"


def lengths(seqs: Sequences) -> DataFrame:
    """``sid, n``: of a store read, of entries counted."""
    return seqs.lengths if isinstance(seqs, Store) else seqs.groupBy("sid").agg(F.count("*").alias("n"))


def chunks(seqs: Sequences, halo: int = 0, size: int = CHUNK, value: str = "iv") -> DataFrame:
    """``sid, chunk_no, start_pos, own, values``: ``own`` entries belong to the chunk, up to ``halo`` more follow.

    Of a store whose chunks have that size and halo this is a plain read. Of entries, each goes to its chunk and to
    those before it whose halo reaches it. Positions must run from 1 without gaps or repeats; a sequence of which
    only a later part is given fails.
    """
    if isinstance(seqs, Store):
        if size != seqs.size or halo > seqs.halo:
            return chunks(seqs.entries, halo, size, seqs.value)
        return seqs.chunks.withColumn("values", F.slice("values", F.lit(1), F.col("own") + halo)) if halo < seqs.halo else seqs.chunks
    back = -(-halo // size)
    at = F.floor((F.col("pos") - 1) / size)
    if halo:
        first = F.greatest(F.lit(0).cast("bigint"), F.floor((F.col("pos") - 1 - halo) / size), at - back)
        dealt = seqs.select("sid", "pos", value, F.explode(F.sequence(first, at)).alias("chunk_no"))
    else:
        dealt = seqs.select("sid", "pos", value, at.alias("chunk_no"))
    kind = dict(seqs.dtypes)
    ordered = dealt.repartition("sid", "chunk_no").sortWithinPartitions("sid", "chunk_no", "pos").select("sid", "chunk_no", "pos", value)
    return ordered.mapInArrow(lambda batches: _packed(batches, size, halo), f"sid {kind['sid']}, chunk_no bigint, start_pos bigint, own int, values array<{kind[value]}>")


def _packed(batches: Iterator[pa.RecordBatch], size: int, halo: int) -> Iterator[pa.RecordBatch]:
    """Chunks of entries ``(sid, chunk_no, pos, value)`` that come in this order. What is held is a batch and a chunk."""
    rest = None
    for b in batches:
        rest = b if rest is None else pa.concat_batches([rest, b])
        ends = _chunk_ends(rest)
        cut = ends[-2] if len(ends) > 1 else 0
        if cut:
            yield _chunks_of(rest.slice(0, cut), ends[:-1], size)
        rest = rest.slice(cut)
        if rest.num_rows > size + halo:
            raise ValueError(GAPS)
    if rest is not None and rest.num_rows:
        yield _chunks_of(rest, _chunk_ends(rest), size)


def _chunk_ends(rows: pa.RecordBatch) -> np.ndarray:
    """Where each run of rows of one chunk ends."""
    sids = rows.column(0).dictionary_encode().indices.fill_null(-1).to_numpy(zero_copy_only=False)
    numbers = rows.column(1).to_numpy(zero_copy_only=False)
    return np.append(np.nonzero((sids[1:] != sids[:-1]) | (numbers[1:] != numbers[:-1]))[0] + 1, rows.num_rows) if rows.num_rows else np.zeros(0, np.int64)


def _chunks_of(rows: pa.RecordBatch, ends: np.ndarray, size: int) -> pa.RecordBatch:
    firsts = np.concatenate([[0], ends[:-1]])
    start = rows.column(1).to_numpy(zero_copy_only=False)[firsts] * size + 1
    counts = ends - firsts
    if not np.array_equal(rows.column(2).to_numpy(zero_copy_only=False), np.arange(rows.num_rows) + np.repeat(start - firsts, counts)):
        raise ValueError(GAPS)
    values = pa.ListArray.from_arrays(pa.array(np.append(0, ends), pa.int32()), rows.column(3))
    first = pa.array(firsts)
    return pa.RecordBatch.from_arrays([rows.column(0).take(first), rows.column(1).take(first), pa.array(start), pa.array(np.minimum(size, counts), pa.int32()), values], ["sid", "chunk_no", "start_pos", "own", "values"])
