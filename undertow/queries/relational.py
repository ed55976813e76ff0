"""Queries on the relational surroundings: series of other tables, joins in time and by range, roll-ups, ranks,
frames, scalar functions, sketches and user-defined functions."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from undertow.functions import columns, udfs
from undertow.functions.features import FeatureSpec
from undertow.operators import joins
from undertow.operators.index import build_box_index
from undertow.queries import sql
from undertow.sources.chunks import chunks, write_chunks
from undertow.sources.sequences import WORKLOADS, numbered, whole
from undertow.sources.tables import read_table

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}


def query(oracle: str | None = None) -> Callable[[Query], Query]:
    def put(f: Query) -> Query:
        QUERIES[f.__name__] = f
        if oracle is not None:
            SQL[f.__name__] = oracle
        return f

    return put


def _hundredths(c: str) -> F.Column:
    return F.round(F.col(c) * 100).cast("bigint")


_B = sql.SEQUENCES["balance"]


@query(f"select pos, round(avg(iv) over (order by pos rows between 9 preceding and current row), 6) as v from ({_B})")
def pre_moving_avg(spark: SparkSession, sf: str) -> DataFrame:
    return columns.pre_moving_avg(WORKLOADS["balance"](spark, sf), 10).select("pos", F.round("v", 6).alias("v"))


@query(f"select pos, round((iv - m) / s, 6) as v from ({_B}), (select avg(iv) as m, stddev_pop(iv) as s from ({_B}))")
def pre_normalised(spark: SparkSession, sf: str) -> DataFrame:
    return columns.pre_normalise(WORKLOADS["balance"](spark, sf)).select("pos", F.round("v", 6).alias("v"))


@query(f"select pos, round(0.5 * iv + 3, 6) as v from ({_B})")
def pre_shift_scale(spark: SparkSession, sf: str) -> DataFrame:
    return columns.pre_shift_scale(WORKLOADS["balance"](spark, sf), 0.5, 3.0).select("pos", F.round("v", 6).alias("v"))


_P = "(select event_id, user_id, ts from events where event_type = 'purchase')"
_V = "(select event_id, user_id, ts from events where event_type = 'view')"


@query(f"select p.event_id, max_by(v.event_id, (v.ts, v.event_id)) as view_id from {_P} p left join {_V} v on v.user_id = p.user_id and v.ts <= p.ts group by p.event_id")
def asof_events(spark: SparkSession, sf: str) -> DataFrame:
    e = read_table(spark, sf, "events")
    left = e.where("event_type = 'purchase'").select("user_id", "ts", "event_id")
    right = e.where("event_type = 'view'").select("user_id", "ts", F.col("event_id").alias("view_id"))
    return joins.asof_join(left, right, "user_id", "ts", "view_id", "event_id").select("event_id", "view_id")


@query(f"select p.event_id, v.event_id as view_id from {_P} p join {_V} v on v.user_id = p.user_id and v.ts between p.ts - interval 1 hour and p.ts")
def interval_events(spark: SparkSession, sf: str) -> DataFrame:
    e = read_table(spark, sf, "events").withColumn("s", F.unix_micros(F.col("ts").cast("timestamp")))
    left = e.where("event_type = 'purchase'").select("user_id", (F.col("s") - 3_600_000_000).alias("lo"), F.col("s").alias("hi"), "event_id")
    right = e.where("event_type = 'view'").select("user_id", "s", F.col("event_id").alias("view_id"))
    return joins.range_join(right, left, "s", "lo", "hi", 3_600_000_000, ["user_id"]).select("event_id", "view_id")


@query(f"with e as ({sql.SEQUENCES['periodic']}), {sql.boxes(FeatureSpec('haar', 512), 256)} select start_off, count(*) as n, cast(sum(iv) as bigint) as total from b join e on pos between start_off and end_off group by start_off")
def range_join_boxes(spark: SparkSession, sf: str) -> DataFrame:
    seqs = WORKLOADS["periodic"](spark, sf)
    boxes = build_box_index(seqs, FeatureSpec("haar", 512), fixed=256).select("sid", "start_off", "end_off")
    found = joins.range_join(seqs, boxes, "pos", "start_off", "end_off", 256, ["sid"])
    return found.groupBy("start_off").agg(F.count("*").alias("n"), F.sum("iv").alias("total"))


_METRIC = "select event_type, cast(date_trunc('day', ts) as date) as day, user_id % 3 as bucket, cast(round(value * 100) as bigint) as v from events"


def _metric(spark: SparkSession, sf: str) -> DataFrame:
    return read_table(spark, sf, "events").select("event_type", F.to_date("ts").alias("day"), F.pmod("user_id", F.lit(3)).alias("bucket"), _hundredths("value").alias("v"))


@query(f"select event_type, day, count(*) as n, cast(sum(v) as bigint) as total from ({_METRIC}) group by rollup (event_type, day)")
def rollup_metrics(spark: SparkSession, sf: str) -> DataFrame:
    return _metric(spark, sf).rollup("event_type", "day").agg(F.count("*").alias("n"), F.sum("v").alias("total"))


@query(f"select event_type, bucket, count(*) as n, cast(sum(v) as bigint) as total from ({_METRIC}) group by cube (event_type, bucket)")
def cube_metrics(spark: SparkSession, sf: str) -> DataFrame:
    return _metric(spark, sf).cube("event_type", "bucket").agg(F.count("*").alias("n"), F.sum("v").alias("total"))


@query(f"select event_type, bucket, count(*) as n, cast(sum(v) as bigint) as total from ({_METRIC}) group by grouping sets ((event_type), (bucket), ())")
def grouping_sets_metrics(spark: SparkSession, sf: str) -> DataFrame:
    sets = [[F.col("event_type")], [F.col("bucket")], []]
    return _metric(spark, sf).groupingSets(sets, "event_type", "bucket").agg(F.count("*").alias("n"), F.sum("v").alias("total"))


@query("select o_orderpriority, " + ", ".join(f"cast(sum(cast(round(o_totalprice * 100) as bigint)) filter (where o_orderstatus = '{s}') as bigint) as {s.lower()}_total" for s in "FOP") + " from orders group by o_orderpriority")
def pivot_by_status(spark: SparkSession, sf: str) -> DataFrame:
    o = read_table(spark, sf, "orders").withColumn("v", _hundredths("o_totalprice"))
    wide = o.groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O", "P"]).agg(F.sum("v"))
    return wide.select("o_orderpriority", F.col("F").alias("f_total"), F.col("O").alias("o_total"), F.col("P").alias("p_total"))


@query("select o_orderkey, rank() over w as r, dense_rank() over w as dr, row_number() over (partition by o_custkey order by o_orderdate, o_orderkey) as rn, round(percent_rank() over w, 9) as pr, round(cume_dist() over w, 9) as cd from orders window w as (partition by o_custkey order by o_orderdate)")
def rank_functions(spark: SparkSession, sf: str) -> DataFrame:
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate")
    rn = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    return read_table(spark, sf, "orders").select("o_orderkey", F.rank().over(w).alias("r"), F.dense_rank().over(w).alias("dr"), F.row_number().over(rn).alias("rn"), F.round(F.percent_rank().over(w), 9).alias("pr"), F.round(F.cume_dist().over(w), 9).alias("cd"))


@query("select event_id, first_value(event_id) over w as f, last_value(event_id) over w as l, nth_value(event_id, 2) over w as n2, lag(event_id) over o as lg, lead(event_id, 2) over o as ld from events window o as (partition by user_id order by ts, event_id), w as (partition by user_id order by ts, event_id rows between 2 preceding and 2 following)")
def frame_functions(spark: SparkSession, sf: str) -> DataFrame:
    o = Window.partitionBy("user_id").orderBy("ts", "event_id")
    w = o.rowsBetween(-2, 2)
    return read_table(spark, sf, "events").select("event_id", F.first("event_id").over(w).alias("f"), F.last("event_id").over(w).alias("l"), F.nth_value("event_id", 2).over(w).alias("n2"), F.lag("event_id").over(o).alias("lg"), F.lead("event_id", 2).over(o).alias("ld"))


@query("select o_orderkey, ntile(4) over (partition by o_orderpriority order by o_totalprice, o_orderkey) as tile from orders")
def ntile_tiles(spark: SparkSession, sf: str) -> DataFrame:
    w = Window.partitionBy("o_orderpriority").orderBy("o_totalprice", "o_orderkey")
    return read_table(spark, sf, "orders").select("o_orderkey", F.ntile(4).over(w).alias("tile"))


@query(" union all ".join(f"select sid, round(avg(abs(iv - before)), 6) as step from (select sid, iv, lag(iv) over (partition by sid order by pos) as before from ({sql.SEQUENCES[s]})) group by sid" for s in ("balance", "walk", "periodic", "noise")))
def neighbour_change(spark: SparkSession, sf: str) -> DataFrame:
    """Neighbours meet by position, so no task orders a whole sequence."""
    out = None
    for name in ("balance", "walk", "periodic", "noise"):
        seqs = WORKLOADS[name](spark, sf)
        after = seqs.select("sid", (F.col("pos") - 1).alias("pos"), F.col("iv").alias("next"))
        rows = seqs.join(after, ["sid", "pos"]).groupBy("sid").agg(F.round(F.avg(F.abs(F.col("next") - F.col("iv"))), 6).alias("step"))
        out = rows if out is None else out.unionByName(rows)
    return out


@query(f"select sid, pos, iv from (select *, row_number() over (partition by sid order by iv desc, pos) as r from ({sql.SEQUENCES['supplier']})) where r <= 3")
def topk_per_seq(spark: SparkSession, sf: str) -> DataFrame:
    w = Window.partitionBy("sid").orderBy(F.col("iv").desc(), "pos")
    return WORKLOADS["supplier"](spark, sf).withColumn("r", F.row_number().over(w)).where("r <= 3").drop("r")


@query(f"select sid, pos, iv from ({sql.SEQUENCES['walk']}) order by iv desc, pos limit 10")
def global_topk(spark: SparkSession, sf: str) -> DataFrame:
    return WORKLOADS["walk"](spark, sf).orderBy(F.col("iv").desc(), "pos").limit(10)


@query("select event_id, cast(json_extract_string(props, '$.k') as bigint) as k from events where props like '%\"k\"%'")
def json_props(spark: SparkSession, sf: str) -> DataFrame:
    return read_table(spark, sf, "events").where(F.col("props").contains('"k"')).select("event_id", F.get_json_object("props", "$.k").cast("bigint").alias("k"))


@query("select cast(date_trunc('day', ts) as date) as day, count(*) as n, cast(sum(cast(round(value * 100) as bigint)) as bigint) as total, cast(date_diff('day', (select min(cast(date_trunc('day', ts) as date)) from events), cast(date_trunc('day', ts) as date)) as int) as since from events group by 1, 4")
def date_resample(spark: SparkSession, sf: str) -> DataFrame:
    e = read_table(spark, sf, "events")
    first = e.agg(F.min(F.to_date("ts")).alias("d0"))
    days = e.groupBy(F.to_date("ts").alias("day")).agg(F.count("*").alias("n"), F.sum(_hundredths("value")).alias("total"))
    return days.crossJoin(F.broadcast(first)).select("day", "n", "total", F.datediff("day", "d0").alias("since"))


@query("select doc_id, length(lower(regexp_replace(text, '[0-9]+', '#', 'g'))) as n, concat_ws('-', lang, source) as tag from documents")
def string_wordlen(spark: SparkSession, sf: str) -> DataFrame:
    return read_table(spark, sf, "documents").select("doc_id", F.length(F.lower(F.regexp_replace("text", "[0-9]+", "#"))).cast("bigint").alias("n"), F.concat_ws("-", "lang", "source").alias("tag"))


@query(f"""with c as (select chunk, list(iv order by pos) as v from (select (pos - 1) // 64 as chunk, pos, iv from ({_B})) group by chunk)
select chunk, list_max(v) as top, list_min(v) as low, len(list_filter(v, lambda x: x > 0)) as positive, v[1:3] as head, list_aggregate(v, 'sum')::bigint as total from c""")
def map_array_ops(spark: SparkSession, sf: str) -> DataFrame:
    c = chunks(WORKLOADS["balance"](spark, sf), 0, 64)
    m = F.map_from_arrays(F.array(F.lit("top"), F.lit("low")), F.array(F.array_max("values"), F.array_min("values")))
    total = F.aggregate("values", F.lit(0).cast("bigint"), lambda s, x: s + x)
    return c.select(F.col("chunk_no").alias("chunk"), m["top"].alias("top"), m["low"].alias("low"), F.size(F.filter("values", lambda x: x > 0)).cast("bigint").alias("positive"), F.slice("values", 1, 3).alias("head"), total.alias("total"))


@query(f"select pos, bit_count(abs(iv)) as ones, abs(iv) << 2 as left2, abs(iv) & 7 as low3, cast(floor(sqrt(abs(iv))) as bigint) as root, ((iv % 7) + 7) % 7 as m from ({_B})")
def math_bits(spark: SparkSession, sf: str) -> DataFrame:
    a = F.abs("iv")
    return WORKLOADS["balance"](spark, sf).select("pos", F.bit_count(a).alias("ones"), F.shiftleft(a, 2).alias("left2"), a.bitwiseAND(F.lit(7)).alias("low3"), F.floor(F.sqrt(a)).alias("root"), F.pmod("iv", F.lit(7)).alias("m"))


@query("select event_type, " + ", ".join(f"quantile_disc(value, {p}) as p{int(p * 100)}" for p in (0.1, 0.5, 0.9)) + " from events group by event_type")
def exact_percentiles(spark: SparkSession, sf: str) -> DataFrame:
    read_table(spark, sf, "events").createOrReplaceTempView("undertow_events")
    parts = ", ".join(f"percentile_disc({p}) within group (order by value) as p{int(p * 100)}" for p in (0.1, 0.5, 0.9))
    return spark.sql(f"select event_type, {parts} from undertow_events group by event_type")


@query()
def approx_distinct(spark: SparkSession, sf: str) -> DataFrame:
    return read_table(spark, sf, "events").groupBy("event_type").agg(F.approx_count_distinct("user_id", 0.02).alias("users"))


@query()
def kll_quantiles(spark: SparkSession, sf: str) -> DataFrame:
    sketch = F.expr("kll_sketch_get_quantile_double(kll_sketch_agg_double(value), 0.5D)")
    return read_table(spark, sf, "events").groupBy("event_type").agg(sketch.alias("median"))


@query(f"select chunk, count(*) as n, round(corr(pos, iv), 6) as r, round((sum(power(iv - m, 3)) / count(*)) / power(sum(power(iv - m, 2)) / count(*), 1.5), 6) as skew from (select (pos - 1) // 512 as chunk, pos, iv, avg(iv) over (partition by (pos - 1) // 512) as m from ({_B})) group by chunk having count(*) = 512")
def moments(spark: SparkSession, sf: str) -> DataFrame:
    chunk = F.floor((F.col("pos") - 1) / 512).alias("chunk")
    rows = WORKLOADS["balance"](spark, sf).groupBy(chunk).agg(F.count("*").alias("n"), F.round(F.corr("pos", "iv"), 6).alias("r"), F.round(F.skewness("iv"), 6).alias("skew"))
    return rows.where("n = 512")


@query("select event_type, count(*) as held, count(*) as n from events group by event_type")
def histograms(spark: SparkSession, sf: str) -> DataFrame:
    """The bins of a numeric histogram hold every value."""
    bins = F.histogram_numeric("value", F.lit(20))
    held = F.aggregate(F.transform(bins, lambda x: x["y"].cast("double")), F.lit(0.0), lambda s, y: s + y)
    return read_table(spark, sf, "events").groupBy("event_type").agg(F.round(held).cast("bigint").alias("held"), F.count("*").alias("n"))


@query(f"""with w as (select (pos - 1) // 256 as wid, list(iv::double order by pos) as v from ({_B}) group by 1 having count(*) = 256)
select a.wid, round(list_distance(a.v, b.v), 6) as d, round(list_sum(a.v) / 16, 6) as haar0, round(list_sum(a.v) / 16, 6) as dft0, cast(greatest(0, (a.wid + 768) // 256 - (a.wid + 255) // 256) as bigint) as windows from w a join w b on b.wid = a.wid + 1""")
def sql_functions(spark: SparkSession, sf: str) -> DataFrame:
    """The SQL names, called from SQL."""
    columns.register(spark)
    values = F.transform("values", lambda x: x.cast("double")).alias("v")
    chunks(WORKLOADS["balance"](spark, sf), 0, 256).where(F.size("values") == 256).select(F.col("chunk_no").alias("wid"), values).createOrReplaceTempView("undertow_windows")
    return spark.sql(
        "select a.wid, round(ts_l2(a.v, b.v), 6) as d, round(ts_haar(a.v)[0], 6) as haar0, round(ts_dft(a.v)[0], 6) as dft0, ts_included_windows(a.wid + 1, 768, 256) as windows from undertow_windows a join undertow_windows b on b.wid = a.wid + 1"
    )


@query(f"""with e as ({_B}), x as (select pos as off, list(iv::double) over (order by pos rows between current row and 15 following) as v from e),
q as (select v as q from x where off = 100),
d as (select off, cast(list_dot_product(v, v) - 2 * list_dot_product(v, q) + list_dot_product(q, q) as bigint) as d2 from x, q where len(v) = 16)
select off, d2 from d where d2 <= 40000""")
def udtf_matches(spark: SparkSession, sf: str) -> DataFrame:
    """The disjoint-data matcher as a table function over chunks."""
    spark.udtf.register("ddm_matches", udfs.DisjointMatches)
    seqs = write_chunks(WORKLOADS["balance"](spark, sf))
    seqs.chunks.createOrReplaceTempView("undertow_written")
    q = [r["iv"] for r in seqs.entries.where("pos between 100 and 115").orderBy("pos").collect()]
    return spark.sql(f"select off, d2 from undertow_written, lateral ddm_matches(start_pos, own, values, array({', '.join(map(str, q))}), 8, 40000D)")


@query(f"with c as (select chunk, list(iv::double order by pos) as v from (select (pos - 1) // 64 as chunk, pos, iv from ({_B})) group by chunk) select a.chunk, round(list_distance(a.v, b.v), 6) as d from c a join c b on b.chunk = a.chunk + 1 where len(a.v) = len(b.v)")
def udf_l2(spark: SparkSession, sf: str) -> DataFrame:
    c = chunks(WORKLOADS["balance"](spark, sf), 0, 64).select(F.col("chunk_no").alias("chunk"), F.transform("values", lambda x: x.cast("double")).alias("v"))
    b = c.select((F.col("chunk") - 1).alias("chunk"), F.col("v").alias("w"))
    pairs = c.join(b, "chunk").where(F.size("v") == F.size("w"))
    return pairs.select("chunk", F.round(udfs.l2_udf("v", "w"), 6).alias("d"))


@query(f"select chunk, first as start, total from (select (pos - 1) // 64 as chunk, (pos - 1) % 64 + 1 as first, sum(iv) over (partition by (pos - 1) // 64 order by pos rows between current row and 15 following)::bigint as total, count(*) over (partition by (pos - 1) // 64 order by pos rows between current row and 15 following) as n from ({_B})) where n = 16")
def udtf_sliding(spark: SparkSession, sf: str) -> DataFrame:
    spark.udtf.register("sliding_windows", udfs.SlidingWindows)
    chunks(WORKLOADS["balance"](spark, sf), 0, 64).select("chunk_no", "values").createOrReplaceTempView("undertow_chunks")
    rows = spark.sql("select chunk_no as chunk, start, part from undertow_chunks, lateral sliding_windows(values, 16)")
    return rows.select("chunk", "start", F.aggregate("part", F.lit(0).cast("bigint"), lambda s, x: s + x).alias("total"))


@query(f"select (pos - 1) // 256 as wid, cast(sum(iv * iv) as double) as energy from ({_B}) group by 1")
def udaf_features(spark: SparkSession, sf: str) -> DataFrame:
    seqs = WORKLOADS["balance"](spark, sf)
    return seqs.groupBy(F.floor((F.col("pos") - 1) / 256).alias("wid")).agg(udfs.window_energy("iv").alias("energy"))


@query("select conv_id, row_number() over (partition by conv_id order by turn) as pos, length(text) as iv from conversations")
def conv_turn_series(spark: SparkSession, sf: str) -> DataFrame:
    w = Window.partitionBy("conv_id").orderBy("turn")
    return read_table(spark, sf, "conversations").select("conv_id", F.row_number().over(w).alias("pos"), F.length("text").cast("bigint").alias("iv"))


@query("select row_number() over (order by page_id) as pos, length(html) as iv from pages")
def page_size_series(spark: SparkSession, sf: str) -> DataFrame:
    return numbered(read_table(spark, sf, "pages"), F.floor(F.col("page_id") / 1024), ["page_id"], F.length("html").cast("bigint")).select("pos", F.col("step").alias("iv"))


@query("select row_number() over (order by p_partkey) as pos, cast(round(p_retailprice) as bigint) as iv from part")
def part_price_series(spark: SparkSession, sf: str) -> DataFrame:
    return numbered(read_table(spark, sf, "part"), F.floor(F.col("p_partkey") / 1024), ["p_partkey"], whole(F.col("p_retailprice"))).select("pos", F.col("step").alias("iv"))
