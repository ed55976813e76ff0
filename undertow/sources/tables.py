"""Readers and writers of tables, sequences, chunks and indexes."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Columns that this library reads of each table.
SCHEMAS = {
    "events": "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string",
    "orders": "o_orderkey bigint, o_custkey bigint, o_orderstatus string, o_totalprice double, o_orderdate timestamp_ntz, o_orderpriority string",
    "lineitem": "l_orderkey bigint, l_partkey bigint, l_suppkey bigint, l_linenumber int, l_quantity double, l_extendedprice double, l_shipdate timestamp_ntz",
    "supplier": "s_suppkey bigint, s_name string, s_nationkey int, s_acctbal double",
    "nation": "n_nationkey int, n_name string, n_regionkey int",
    "region": "r_regionkey int, r_name string",
    "part": "p_partkey bigint, p_name string, p_retailprice double",
    "documents": "doc_id bigint, text string, lang string, source string, n_chars bigint",
    "embeddings": "vec_id bigint, embedding array<float>, label int",
    "pages": "page_id bigint, url string, html string",
    "benchmark": "item_id bigint, text string",
    "labels": "doc_id bigint, quality int, toxic int",
    "conversations": "conv_id bigint, turn bigint, role string, text string",
}
SEQUENCE = "sid string, pos bigint, iv bigint"


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A table with the declared columns; a missing column or another type is an error."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    have = {f.name: f.dataType.simpleString() for f in df.schema}
    wanted = spark.createDataFrame([], SCHEMAS[name]).schema
    wrong = [f"{f.name} {f.dataType.simpleString()}" for f in wanted if have.get(f.name) != f.dataType.simpleString()]
    if wrong:
        raise ValueError(f"{name} lacks {', '.join(wrong)}")
    return df.select(*[f.name for f in wanted])


def read_sequence(spark: SparkSession, fmt: str, path: str, schema: str = SEQUENCE, **options: str) -> DataFrame:
    """Entries from CSV, JSON, text, ORC or Parquet with a stated schema; nulls are refused when read."""
    if fmt == "text":
        fields = F.split("value", options.get("sep", ","))
        df = spark.read.text(path).select(fields[0].alias("sid"), fields[1].cast("bigint").alias("pos"), fields[2].cast("bigint").alias("iv"))
    else:
        df = spark.read.format(fmt).schema(schema).options(**options).load(path)
    return checked(df)


def checked(seqs: DataFrame) -> DataFrame:
    """``seqs`` whose entries fail the job if an id, a position or a value is null or not a number."""
    bad = F.col("sid").isNull() | F.col("pos").isNull() | F.col("iv").isNull()
    return seqs.withColumn("iv", F.when(bad, F.raise_error(F.lit("a sequence entry is null")).cast("bigint")).otherwise(F.col("iv")))


def from_arrays(spark: SparkSession, arrays: dict[str, list[int]]) -> DataFrame:
    """Entries of small sequences held in memory."""
    rows = [(sid, i + 1, int(v)) for sid, values in arrays.items() for i, v in enumerate(values)]
    return spark.createDataFrame(rows, SEQUENCE)


def write_index(index: DataFrame, path: str, partition_by: list[str] | None = None) -> None:
    """An index as Parquet in the order that it has (see ``cluster_index``), a folder for each value of
    ``partition_by`` if given."""
    writer = index.write.mode("overwrite")
    (writer.partitionBy(*partition_by) if partition_by else writer).parquet(path)


def open_index(spark: SparkSession, path: str, columns: list[str] | None = None) -> DataFrame:
    """A written index, of its columns those that are asked for."""
    index = spark.read.parquet(path)
    return index.select(*columns) if columns else index


def write_bucketed(df: DataFrame, name: str, path: str, buckets: int, *keys: str) -> DataFrame:
    """``df`` as table ``name`` with its files at ``path``, bucketed and sorted by ``keys``: joins on them move no rows
    of it."""
    df.repartition(buckets, *keys).write.format("parquet").mode("overwrite").bucketBy(buckets, *keys).sortBy(*keys).option("path", path).saveAsTable(name)
    return df.sparkSession.table(name)


def register(spark: SparkSession, **tables: DataFrame) -> None:
    """Temporary views by name."""
    for name, df in tables.items():
        df.createOrReplaceTempView(name)
