"""Streams: an index that grows as windows fill, standing queries, and event-time aggregates.

A sequence's state is its entries since the last full window, or the last L-1 entries, with the next position.
Entries that come out of order wait in the state until those before them are there; entries at a position that was
passed already are dropped, as what was given out cannot change.
"""

from __future__ import annotations

from collections.abc import Iterator
from typing import Any

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from undertow.functions.features import FeatureSpec, window_features
from undertow.operators.match import QuerySet

STATE = "next long, values array<long>, early_pos array<long>, early array<long>"


def _arrived(state: GroupState, parts: Iterator[pd.DataFrame]) -> tuple[int, np.ndarray, dict[int, int]]:
    """Next position, the entries held in order with those that now follow, and those still ahead of them."""
    nxt, values, early_pos, early = state.get if state.exists else (1, [], [], [])
    waiting = dict(zip(early_pos, early, strict=True))
    for p in parts:
        waiting.update((int(a), int(b)) for a, b in zip(p["pos"], p["iv"], strict=True) if a >= nxt)
    held = list(values)
    while nxt in waiting:
        held.append(waiting.pop(nxt))
        nxt += 1
    return nxt, np.array(held, np.int64), waiting


def _keep(state: GroupState, nxt: int, held: np.ndarray, waiting: dict[int, int]) -> None:
    state.update((nxt, [int(x) for x in held], [int(x) for x in waiting], [int(x) for x in waiting.values()]))


def stream_index(entries: DataFrame, spec: FeatureSpec) -> DataFrame:
    """``entries (sid, pos, iv)`` as a stream -> ``sid, dw_off, f0...``, a row when a disjoint window fills."""

    def run(key: tuple[Any, ...], parts: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        nxt, held, waiting = _arrived(state, parts)
        n = len(held) // spec.w
        starts = np.arange(n) * spec.w
        if n:
            out = pd.DataFrame(dict(zip(spec.names, window_features(held, starts, spec).T, strict=True)))
            out.insert(0, "dw_off", nxt - len(held) + starts)
            out.insert(0, "sid", key[0])
            yield out
        _keep(state, nxt, held[n * spec.w :], waiting)

    schema = "sid string, dw_off long, " + ", ".join(f"{x} {'long' if spec.exact else 'double'}" for x in spec.names)
    return entries.groupBy("sid").applyInPandasWithState(run, schema, STATE, "append", GroupStateTimeout.NoTimeout)


def standing_query(entries: DataFrame, queries: QuerySet) -> DataFrame:
    """``entries`` as a stream -> ``qid, sid, off, d2``, a row when a slice within a query's tolerance ends."""
    longest = queries.longest

    def run(key: tuple[Any, ...], parts: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        before = len(state.get[1]) if state.exists else 0
        nxt, held, waiting = _arrived(state, parts)
        start = nxt - len(held)
        for qid, q in queries.values.items():
            first = max(0, before - len(q) + 1)
            if len(held) - first >= len(q):
                views = np.lib.stride_tricks.sliding_window_view(held[first:], len(q))
                d2 = ((views - q) ** 2).sum(1)
                at = np.nonzero(d2 <= queries.eps2[qid])[0]
                if len(at):
                    yield pd.DataFrame({"qid": qid, "sid": key[0], "off": start + first + at, "d2": d2[at]})
        _keep(state, nxt, held[max(0, len(held) - longest + 1) :], waiting)

    return entries.groupBy("sid").applyInPandasWithState(run, "qid string, sid string, off long, d2 long", STATE, "append", GroupStateTimeout.NoTimeout)


def _timed(events: DataFrame) -> DataFrame:
    return events.withColumn("ts", F.col("ts").cast("timestamp"))


def windowed(events: DataFrame, size: str = "1 hour", slide: str | None = None, late: str = "10 minutes") -> DataFrame:
    """Counts and sums by event-time window and type; rows later than ``late`` are dropped."""
    e = _timed(events).withWatermark("ts", late)
    window = F.window("ts", size, slide) if slide else F.window("ts", size)
    return e.groupBy(window.alias("w"), "event_type").agg(F.count("*").alias("n"), F.sum(F.round(F.col("value") * 100).cast("bigint")).alias("total")).select(F.col("w.start").alias("start"), "event_type", "n", "total")


def sessions(events: DataFrame, gap: str = "30 minutes", late: str = "10 minutes") -> DataFrame:
    e = _timed(events).withWatermark("ts", late)
    return e.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("start"), "n")


def deduplicated(events: DataFrame, late: str = "10 minutes") -> DataFrame:
    """One row for each event_id within the watermark."""
    return _timed(events).withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def pairs_within(views: DataFrame, purchases: DataFrame, hours: int = 1, late: str = "10 minutes") -> DataFrame:
    """Stream-stream join: purchases with the same user's views up to ``hours`` before."""
    v = _timed(views).withWatermark("ts", late).select(F.col("user_id").alias("v_user"), F.col("ts").alias("v_ts"), F.col("event_id").alias("view_id"))
    p = _timed(purchases).withWatermark("ts", late)
    within = (F.col("user_id") == F.col("v_user")) & (F.col("v_ts") <= F.col("ts")) & (F.col("v_ts") >= F.col("ts") - F.expr(f"interval {hours} hours"))
    return p.join(v, within).select("event_id", "view_id")


def with_static(events: DataFrame, static: DataFrame, key: str) -> DataFrame:
    """Stream-static join: each event with the row of its ``key``; Spark broadcasts the static side while it is small."""
    return events.join(static, key)


def late_rows(events: DataFrame, limit: Any) -> DataFrame:
    """Rows older than a stated watermark."""
    return _timed(events).where(F.col("ts") < F.lit(limit))


def split_late(events: DataFrame, path: str, late: str = "10 minutes") -> tuple[DataFrame, DataFrame]:
    """Runs ``events`` to its end and writes the rows in time and the late ones apart; both as batches.

    A row is late if it is older than the newest row of the micro-batches before its own by more than ``late``: what
    was given out for its time cannot change. The newest time is written with each batch, and a batch that is run
    again overwrites its own folders, so a restart gives the same split.
    """
    spark = events.sparkSession

    def one(batch: DataFrame, number: int) -> None:
        rows = batch.persist()
        known = [] if number == 0 else batch.sparkSession.read.parquet(f"{path}/top").where(F.col("batch") < number).agg(F.max("top")).first()
        top = known[0] if known else None
        limit = None if top is None else F.lit(top) - F.expr(f"interval {late}")
        too_late = rows.where("false") if limit is None else late_rows(rows, limit)
        for name, some in (("in_time", rows if limit is None else rows.where(F.coalesce(F.col("ts") >= limit, F.lit(True)))), ("late", too_late)):
            some.write.mode("overwrite").parquet(f"{path}/{name}/batch={number}")
        rows.agg(F.max("ts").alias("top")).write.mode("overwrite").parquet(f"{path}/top/batch={number}")
        rows.unpersist()

    timed = _timed(events)
    timed.writeStream.foreachBatch(one).trigger(availableNow=True).option("checkpointLocation", f"{path}/checkpoint").start().awaitTermination()
    kinds = ", ".join(f"`{n}` {t}" for n, t in timed.dtypes)
    in_time, too_late = (spark.read.schema(f"{kinds}, batch int").parquet(f"{path}/{name}") for name in ("in_time", "late"))
    return in_time, too_late


def drain(stream: DataFrame, path: str, mode: str = "append") -> DataFrame:
    """Runs a streaming DataFrame over all that its source has, into Parquet at ``path``; the result as a batch. In
    complete mode that is what the last micro-batch gave, in update mode the rows of all. No row goes to the driver."""
    spark, out = stream.sparkSession, f"{path}/out"
    writer = stream.writeStream.outputMode(mode).trigger(availableNow=True).option("checkpointLocation", f"{path}/checkpoint")
    if mode == "append":
        writer.format("parquet").option("path", out).start().awaitTermination()
        return spark.read.schema(stream.schema).parquet(out)

    def one(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{out}/batch={0 if mode == 'complete' else number}")

    spark.createDataFrame([], stream.schema).write.parquet(f"{out}/batch=0")
    writer.foreachBatch(one).start().awaitTermination()
    kinds = ", ".join(f"`{n}` {t}" for n, t in stream.dtypes)
    return spark.read.schema(f"{kinds}, batch int").parquet(out).drop("batch")
