"""Streams over the events table held against the same results in batch."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from undertow.functions.features import FeatureSpec
from undertow.plans.calibrate import draw_queries, exact_eps2
from undertow.queries import sql
from undertow.session import materialise, new_path
from undertow.sources.chunks import write_chunks
from undertow.sources.sequences import WORKLOADS
from undertow.sources.tables import read_table
from undertow.streaming import matching as st

SPEC = FeatureSpec("haar", 16)
JS = tuple(range(10))
FILES = 4


def _stream(spark: SparkSession, table: DataFrame, name: str, by: str, files: int = FILES) -> DataFrame:
    """``table`` as a stream of ``files`` micro-batches, ranges of ``by`` in rising order."""
    path = new_path(spark, name)
    at = F.unix_micros(F.col(by).cast("timestamp")) if by == "ts" else F.col(by)
    low, high = table.agg(F.min(at), F.max(at)).first()
    part = F.least(F.lit(files - 1), F.floor((at - low) * files / (high - low + 1)))
    for k in range(files):  # a file source reads in the order of writing
        table.where(part == k).coalesce(1).write.mode("append").parquet(path)
    return spark.readStream.schema(table.schema).option("maxFilesPerTrigger", 1).parquet(path)


def stream_index_parity(spark: SparkSession, sf: str) -> DataFrame:
    entries = materialise(WORKLOADS["user"](spark, sf), "user")
    return st.drain(st.stream_index(_stream(spark, entries, "entries", "pos"), SPEC), new_path(spark, "stream"))


def stream_match_parity(spark: SparkSession, sf: str) -> DataFrame:
    entries = materialise(WORKLOADS["user"](spark, sf), "user")
    seqs = write_chunks(entries)
    queries = exact_eps2(seqs, draw_queries(seqs, 32, JS), 1e-3)
    return st.drain(st.standing_query(_stream(spark, entries, "entries", "pos"), queries), new_path(spark, "stream"))


def stream_window_parity(spark: SparkSession, sf: str) -> DataFrame:
    events = read_table(spark, sf, "events")
    out = st.drain(st.windowed(_stream(spark, events, "events", "ts")), new_path(spark, "stream"), "complete")
    return out.select(F.date_format("start", "yyyy-MM-dd HH:mm").alias("start"), "event_type", "n", "total")


def stream_session_parity(spark: SparkSession, sf: str) -> DataFrame:
    """Sessions that go on from one micro-batch to the next."""
    events = read_table(spark, sf, "events")
    out = st.drain(st.sessions(_stream(spark, events, "events", "ts")), new_path(spark, "stream"), "complete")
    return out.select("user_id", F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "n")


def stream_dedup_parity(spark: SparkSession, sf: str) -> DataFrame:
    """Every event comes twice."""
    events = read_table(spark, sf, "events")
    out = st.drain(st.deduplicated(_stream(spark, events.unionByName(events), "events", "ts")), new_path(spark, "stream"))
    return out.select("event_id", "user_id")


def stream_static_parity(spark: SparkSession, sf: str) -> DataFrame:
    """Events with their user's number of events in all."""
    events = read_table(spark, sf, "events")
    static = materialise(events.groupBy("user_id").agg(F.count("*").alias("n")), "users")
    return st.drain(st.with_static(_stream(spark, events, "events", "ts"), static, "user_id").select("event_id", "user_id", "n"), new_path(spark, "stream"))


def stream_pairs_parity(spark: SparkSession, sf: str) -> DataFrame:
    """Purchases with the same user's views in the day before."""
    events = read_table(spark, sf, "events")
    views, purchases = (_stream(spark, events.where(F.col("event_type") == kind), kind, "ts") for kind in ("view", "purchase"))
    return st.drain(st.pairs_within(views, purchases, 24, "60 days"), new_path(spark, "stream"))


def stream_late_rows(spark: SparkSession, sf: str) -> DataFrame:
    """Every fiftieth event comes after all others: those that are too late by then, and how many are in time."""
    events = read_table(spark, sf, "events").withColumn("arrival", F.when(F.col("event_id") % 50 == 0, F.lit(1 << 40)).otherwise(F.col("event_id")))
    path = new_path(spark, "events")
    for late in (False, True):
        events.where((F.col("arrival") == 1 << 40) == late).coalesce(1).write.mode("append").parquet(path)
    stream = spark.readStream.schema(events.schema).option("maxFilesPerTrigger", 1).parquet(path)
    _, late_rows = st.split_late(stream, new_path(spark, "stream"))
    return late_rows.select("event_id", "user_id")


QUERIES = {f.__name__: f for f in (stream_index_parity, stream_match_parity, stream_window_parity, stream_session_parity, stream_dedup_parity, stream_static_parity, stream_pairs_parity, stream_late_rows)}
SQL = {
    "stream_index_parity": f"with e as ({sql.SEQUENCES['user']}), {sql.disjoint(SPEC)} select * from p",
    "stream_match_parity": sql.brute("user", 32, JS, 1e-3),
    "stream_window_parity": "select strftime(date_trunc('hour', ts), '%Y-%m-%d %H:%M') as start, event_type, count(*) as n, cast(sum(cast(round(value * 100) as bigint)) as bigint) as total from events group by 1, 2",
    "stream_session_parity": """with g as (select user_id, ts, case when ts - lag(ts) over (partition by user_id order by ts) < interval 30 minute then 0 else 1 end as fresh from events),
s as (select user_id, ts, sum(fresh) over (partition by user_id order by ts rows unbounded preceding) as k from g)
select user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') as start, count(*) as n from s group by user_id, k""",
    "stream_dedup_parity": "select event_id, user_id from events",
    "stream_static_parity": "select event_id, user_id, count(*) over (partition by user_id) as n from events",
    "stream_pairs_parity": "select p.event_id, v.event_id as view_id from events p join events v on p.user_id = v.user_id and p.event_type = 'purchase' and v.event_type = 'view' and v.ts <= p.ts and v.ts >= p.ts - interval 24 hour",
    "stream_late_rows": "select event_id, user_id from events where event_id % 50 = 0 and ts < (select max(ts) from events where event_id % 50 <> 0) - interval 10 minute",
}
