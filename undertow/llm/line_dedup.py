"""Line de-duplication with levelled sorted runs of line hashes, in DataFrame functions only.

Documents come in batches of ascending doc_id. A batch's line hashes are merge-joined against the sorted runs of all
earlier batches: a hash that is there was seen before and loses all its lines here; the others are the batch's own
sorted run, and the smallest doc_id of the batch keeps their lines. When a level has ``fanout`` runs they are merged
into one run of the next level.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from undertow.llm.shared import freed, materialise, new_path

BATCHES = 3
FANOUT = 2
LEAST_CHARS = 10
_SPACES = " \t\n\x0b\f\r"
_UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"


def line_key(line: Column) -> Column:
    """A line without ASCII white space at its ends, A-Z lower-cased."""
    key = F.trim(line, F.lit(_SPACES))
    # lower() is the fast way where it can only touch A-Z.
    return F.when(F.length(key) == F.octet_length(key), F.lower(key)).otherwise(F.translate(key, _UPPER, _UPPER.lower()))


class LineRuns:
    """The runs in a shared folder, a list of them for each level: tables of ``h1, h2``, bucketed and sorted by both,
    so that merge joins with them and between them move no rows. ``close`` takes their names out of the catalog."""

    def __init__(self, spark: SparkSession, fanout: int = FANOUT):
        self.spark, self.fanout, self.levels = spark, fanout, [[]]
        self.path = new_path(spark, "runs")
        self.name = f"undertow_{self.path.rsplit('-', 1)[1]}"
        self.buckets = int(spark.conf.get("spark.sql.shuffle.partitions"))
        self.tables: list[str] = []

    def runs(self) -> list[str]:
        return [name for level in self.levels for name in level]

    def add(self, keys: DataFrame) -> DataFrame:
        """``keys (h1, h2, first, last)``, a row for each hash of the batch -> the hashes that have lines to drop,
        with the doc_id that keeps one: null where an earlier batch has it. The batch's new hashes become a run."""
        found, known = keys, F.lit(False)
        for name in self.runs():
            # One merge join for both the rows that the anti-join leaves and those that it takes away.
            one = self.spark.table(name).select("h1", "h2", F.lit(True).alias(f"in_{name}")).hint("merge")
            found, known = found.join(one, ["h1", "h2"], "left"), known | F.col(f"in_{name}").isNotNull()
        met = materialise(found.select("h1", "h2", "first", "last", known.alias("known")), "met")
        new = met.where("not known").select("h1", "h2").repartition(self.buckets, "h1", "h2")
        self.levels[0].append(self._write(new))
        self.compact()
        return met.where("known or first < last").select("h1", "h2", F.when(~F.col("known"), F.col("first")).alias("owner"))

    def compact(self) -> None:
        """Merges a level's runs, which share no hash, into one of the next level when it has ``fanout`` of them."""
        level = 0
        while level < len(self.levels):
            if len(self.levels[level]) >= self.fanout:
                merged = self.spark.table(self.levels[level][0])
                for name in self.levels[level][1:]:
                    merged = merged.join(self.spark.table(name).hint("merge"), ["h1", "h2"], "full")
                if level + 1 == len(self.levels):
                    self.levels.append([])
                self.levels[level + 1].append(self._write(merged))
                self.levels[level] = []
            level += 1

    def _write(self, hashes: DataFrame) -> str:
        name = f"{self.name}_{len(self.tables)}"
        self.tables.append(name)
        with freed(self.spark):
            hashes.write.format("parquet").bucketBy(self.buckets, "h1", "h2").sortBy("h1", "h2").option("path", f"{self.path}/{name}").saveAsTable(name)
        return name

    def close(self) -> None:
        for name in self.tables:
            self.spark.sql(f"drop table if exists {name}")


def lines_of(docs: DataFrame, least: int) -> DataFrame:
    """``docs (doc_id, text)`` -> ``doc_id, h, at, h1, h2`` for the lines whose key has ``least`` code points."""
    lines = docs.select("doc_id", F.xxhash64("text").alias("h"), F.posexplode(F.split("text", "\n", -1)).alias("at", "line"))
    keyed = lines.where(F.length("line") >= least).select("doc_id", "h", "at", line_key(F.col("line")).alias("key")).where(F.length("key") >= least)
    return keyed.select("doc_id", "h", "at", F.xxhash64("key").alias("h1"), F.xxhash64(F.lit(1), "key").alias("h2"))


def deduplicated(docs: DataFrame, batches: int = BATCHES, least: int = LEAST_CHARS, fanout: int = FANOUT) -> DataFrame:
    """``docs`` with ``kept_text, n_lines, n_dropped``, one row for each row, its other columns as they are. Columns
    of ``docs`` with one of those three names are replaced.

    A line's key (see ``line_key``) of at least ``least`` code points that stands in two documents or more keeps
    its lines in the smallest doc_id only. Text is split at line feeds; null or empty text is one empty line and
    keeps the empty text. A null doc_id comes after all others, and rows with one doc_id are one document for
    this purpose. Keys are compared by two 64-bit hashes.

    A batch is a range of doc_id, by approximate quantiles. The lines' hashes are written once, a partition for
    each batch. Hashes with lines to drop are written before lines are joined to them, so that Spark can split a line
    that very many documents share.
    """
    spark = docs.sparkSession
    last = F.lit((1 << 63) - 1)
    text = F.coalesce("text", F.lit(""))
    table = docs.select(F.coalesce(F.col("doc_id").cast("bigint"), last).alias("doc_id"), text.alias("text"))
    cuts = table.agg(F.percentile_approx("doc_id", [i / batches for i in range(1, batches)] or [0.5], 10_000)).first()[0] or []
    cuts = sorted(set(cuts)) if batches > 1 else []
    batch = sum(((F.col("doc_id") > cut).cast("int") for cut in cuts), F.lit(0))
    path = new_path(spark, "lines")
    lines_of(table, least).withColumn("batch", batch).write.partitionBy("batch").parquet(path)
    lines = spark.read.schema("doc_id bigint, h bigint, at int, h1 bigint, h2 bigint, batch int").parquet(path)
    runs, dropped = LineRuns(spark, fanout), None
    for i in range(len(cuts) + 1):
        mine = lines.where(F.col("batch") == i)
        copies = runs.add(mine.groupBy("h1", "h2").agg(F.min("doc_id").alias("first"), F.max("doc_id").alias("last")))
        gone = mine.join(copies, ["h1", "h2"]).where("owner is null or doc_id > owner").select("doc_id", "h", "at")
        dropped = gone if dropped is None else dropped.unionByName(gone)
    runs.close()
    taken = dropped.groupBy(F.col("doc_id").alias("d"), F.col("h").alias("t")).agg(F.array_sort(F.collect_set("at")).alias("gone"))
    # The rows travel as one column, so that no name of theirs can clash.
    keyed = docs.select(F.struct("*").alias("row"), F.coalesce(F.col("doc_id").cast("bigint"), last).alias("d"), F.xxhash64(text).alias("t"))
    joined = keyed.join(taken, ["d", "t"], "left")
    text = F.coalesce("row.text", F.lit(""))
    split = F.split(text, "\n", -1)
    kept = F.array_join(F.filter(split, lambda _, i: ~F.array_contains("gone", i)), "\n")
    added = {
        "kept_text": F.when(F.col("gone").isNull(), text).otherwise(kept),
        "n_lines": (F.length(text) - F.length(F.replace(text, F.lit("\n"), F.lit(""))) + 1).cast("bigint"),
        "n_dropped": F.coalesce(F.size("gone"), F.lit(0)).cast("bigint"),
    }
    made = joined.select("row", F.struct(*[v.alias(k) for k, v in added.items()]).alias("added"))
    return made.select(*[F.col("row").getField(c).alias(c) for c in docs.columns if c not in added], "added.*")
