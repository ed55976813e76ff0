"""Mixing sources to target weights by a low-discrepancy schedule, in DataFrame functions only.

The mix is a row of slots, each a block of ``block_words`` words of one source. Slot i maps its base-2 van der
Corput point through the sources' cumulative shares, so every stretch of the mix holds each source in proportion.
A source's slots are ranked in order; its documents are shuffled by hash and laid end to end (again, if its
target asks for more than it has), and the k-th slot takes the k-th block of that line.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from undertow.llm.shared import SPACE, WORD, materialise

WEIGHTS = (5, 2, 1)
SHARE = 1.5
MOST = 2.0
BLOCK_WORDS = 2048
POINTS = 4096
STRETCH = 4096


def words_of(text: Column | str) -> Column:
    """Number of words of a text; null: 0."""
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("bigint")


def targets(sizes: DataFrame, weights: tuple[int, ...] = WEIGHTS, share: float = SHARE, most: float = MOST) -> DataFrame:
    """``sizes (source, source_size)``, a row for each source -> ``source, source_size, weight, target``.

    Sources in code-point order, null last, get the weights in turn. The targets share ``share`` of all words by
    weight; none exceeds ``most`` times its source, and what is over goes to the others by weight. That fixed
    point is one level: capped sources are those with the smallest cap for their weight.
    """
    everything = Window.partitionBy(F.lit(0))
    in_order = everything.orderBy(F.col("source").asc_nulls_last())
    turn = F.pmod(F.row_number().over(in_order) - 1, F.lit(len(weights)))
    weighed = sizes.withColumn("weight", F.element_at(F.array(*map(F.lit, weights)), (turn + 1).cast("int")).cast("double"))
    weighed = weighed.withColumn("cap", F.col("source_size") * most).withColumn("ratio", F.col("cap") / F.col("weight"))
    rising = everything.orderBy("ratio", F.col("source").asc_nulls_last())
    before = rising.rowsBetween(Window.unboundedPreceding, -1)
    left = F.sum("source_size").over(everything) * share - F.coalesce(F.sum("cap").over(before), F.lit(0.0))
    others = F.sum("weight").over(rising.rowsBetween(Window.currentRow, Window.unboundedFollowing))
    # The level if this source and all of larger ratio are uncapped; the first that it does not reach fixes it.
    levelled = weighed.withColumn("level", left / others)
    fixed = levelled.withColumn("open", F.min(F.when(F.col("level") <= F.col("ratio"), F.col("ratio"))).over(everything))
    level = F.max(F.when((F.col("ratio") == F.col("open")) & (F.col("level") <= F.col("ratio")), F.col("level"))).over(everything)
    return fixed.withColumn("at", level).select("source", "source_size", "weight", F.when(F.col("at").isNull(), F.col("cap")).otherwise(F.least("cap", F.col("weight") * F.col("at"))).alias("target"))


def before(sums: DataFrame, key: str, value: str, stretch: int = STRETCH) -> DataFrame:
    """``sums (source, key, value)``, a row for each source and number ``key`` -> ``s, key, base``: the values of the
    source's smaller keys together. Stretches of keys are summed first, so no task sees all keys of a source."""
    cut = sums.select(F.col("source").alias("s"), key, value, F.floor(F.col(key) / stretch).alias("part"))
    whole = cut.groupBy("s", "part").agg(F.sum(value).alias("in_part"))
    ahead = Window.partitionBy("s").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    whole = whole.select(F.col("s").alias("s_"), F.col("part").alias("part_"), F.coalesce(F.sum("in_part").over(ahead), F.lit(0)).alias("whole"))
    inside = Window.partitionBy("s", "part").orderBy(key).rowsBetween(Window.unboundedPreceding, -1)
    within = cut.withColumn("within", F.coalesce(F.sum(value).over(inside), F.lit(0)))
    joined = within.join(whole, F.col("s").eqNullSafe(F.col("s_")) & (F.col("part") == F.col("part_")))
    return joined.select("s", key, (F.col("whole") + F.col("within")).alias("base"))


def laid_out(docs: DataFrame, rows_a_bucket: int = 512, seed: int = 9) -> DataFrame:
    """``docs (doc_id, source, size, h)`` with ``bucket, rank, position``: each source's documents in an order
    drawn by hash, and the words before each. Sums go bucket by bucket and then over buckets, so no task sees a
    whole source."""
    n = docs.count()
    buckets = 1 << max(0, (n // rows_a_bucket).bit_length())
    drawn = F.xxhash64(F.lit(seed), "doc_id", "h")
    d = docs.withColumn("drawn", drawn).withColumn("bucket", F.pmod(F.shiftright("drawn", 17), F.lit(buckets)))
    base = before(d.groupBy("source", "bucket").agg(F.sum("size").alias("in_bucket")), "bucket", "in_bucket").withColumnRenamed("bucket", "b")
    inside = Window.partitionBy("source", "bucket").orderBy("drawn", "doc_id", "h")
    running = inside.rowsBetween(Window.unboundedPreceding, Window.currentRow)
    placed = d.withColumn("rank", F.row_number().over(inside)).withColumn("within", F.sum("size").over(running) - F.col("size"))
    joined = placed.join(base, placed["source"].eqNullSafe(base["s"]) & (placed["bucket"] == base["b"]))
    return joined.withColumn("position", F.col("base") + F.col("within")).select("doc_id", "h", "source", "size", "bucket", "rank", "position")


def schedule(aims: DataFrame, block_words: int = BLOCK_WORDS) -> DataFrame:
    """``aims (source, target)`` -> ``slot, source, k``: the mix's slots in order; k counts a source's from 0.

    A source gets ceil(target / block_words) slots: a stretch of that many of the 2^m points, m the least that
    suffices. A point is its slot's bits reversed, and so each source's points give its slots without a search.
    """
    spark = aims.sparkSession
    counted = aims.select("source", F.ceil(F.floor("target") / block_words).cast("bigint").alias("n")).where("n > 0")
    rising = Window.partitionBy(F.lit(0)).orderBy(F.col("source").asc_nulls_last())
    edges = counted.withColumn("to", F.sum("n").over(rising)).withColumn("from", F.col("to") - F.col("n"))
    total = counted.agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0]
    m = max(1, (total - 1).bit_length())
    if m > 62:
        raise ValueError("more slots than 62 bits number; use larger blocks")
    stretch = 1 << (m // 2)
    # A large source's points are dealt out in pieces before they become rows.
    some = F.explode(F.sequence(F.floor(F.col("from") / POINTS), F.floor((F.col("to") - 1) / POINTS)))
    dealt = edges.withColumn("some", some).repartition(int(spark.conf.get("spark.sql.shuffle.partitions")), "source", "some")
    low, high = F.greatest("from", F.col("some") * POINTS), F.least("to", (F.col("some") + 1) * POINTS) - 1
    points = dealt.select("source", F.explode(F.sequence(low, high)).alias("point"))
    owned = points.select("source", F.conv(F.reverse(F.lpad(F.bin("point"), m, "0")), 2, 10).cast("bigint").alias("slot"))
    owned = owned.withColumn("stretch", F.floor(F.col("slot") / stretch))
    base = before(owned.groupBy("source", "stretch").agg(F.count("*").alias("c")), "stretch", "c").withColumnRenamed("stretch", "t")
    inside = Window.partitionBy("source", "stretch").orderBy("slot")
    ranked = owned.withColumn("r", F.row_number().over(inside) - 1)
    joined = ranked.join(base, ranked["source"].eqNullSafe(base["s"]) & (ranked["stretch"] == base["t"]))
    return joined.select("slot", "source", (F.col("base") + F.col("r")).alias("k"))


def mix(docs: DataFrame, block_words: int = BLOCK_WORDS, weights: tuple[int, ...] = WEIGHTS, share: float = SHARE, most: float = MOST) -> tuple[DataFrame, DataFrame]:
    """``docs (doc_id, source, text, ...)`` -> the mix and its account.

    The mix has a row for each piece: ``slot, source, doc_id, h, bucket, rank, pass, first_word, n_words, size``; a slot's
    words are a block that may begin or end inside a document, and ``size`` is the document's. The account has a row for each document:
    ``doc_id, size, source, source_size, target, taken``. A source's words in the mix are its target rounded
    down; no document is taken more often than its source goes round, ``most`` times at most. The order is drawn
    by hash of doc_id and text, so reruns agree. Null text has size 0 and null source is a source of its own;
    documents of size 0 stay in the account with nothing taken; repeated rows each count.
    """
    spark = docs.sparkSession
    sized = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), "source", words_of("text").alias("size"), F.xxhash64("text").alias("h"))
    sized = materialise(sized, "sizes")
    aims = materialise(targets(sized.groupBy("source").agg(F.sum("size").alias("source_size")), weights, share, most), "targets")
    lines = laid_out(sized)
    # A row for each source; Spark broadcasts it while it is small.
    joined = lines.join(aims.withColumnRenamed("source", "of"), lines["source"].eqNullSafe(F.col("of"))).drop("of")
    lines = materialise(joined, "lines")
    rounds = F.sequence(F.lit(0), F.greatest(F.lit(0), F.ceil(F.col("target") / F.greatest("source_size", F.lit(1))).cast("int") - 1))
    copies = lines.where("size > 0").withColumn("pass", F.explode(rounds)).withColumn("from", F.col("position") + F.col("pass") * F.col("source_size"))
    copies = copies.withColumn("to", F.least(F.col("from") + F.col("size"), F.floor("target"))).where("to > from")
    block = F.explode(F.sequence(F.floor(F.col("from") / block_words), F.floor((F.col("to") - 1) / block_words)))
    pieces = copies.withColumn("k", block)
    low, high = F.greatest("from", F.col("k") * block_words), F.least("to", (F.col("k") + 1) * block_words)
    pieces = pieces.select("doc_id", "h", F.col("source").alias("of"), "bucket", "rank", "pass", "k", (low - F.col("from")).alias("first_word"), (high - low).alias("n_words"), "size")
    slots = schedule(aims, block_words)
    mixed = slots.join(pieces, slots["source"].eqNullSafe(pieces["of"]) & (slots["k"] == pieces["k"])).select("slot", "source", "doc_id", "h", "bucket", "rank", "pass", "first_word", "n_words", "size")
    taken = mixed.groupBy("source", "bucket", "rank").agg(F.sum("n_words").alias("words"))
    taken = taken.select(F.col("source").alias("s"), F.col("bucket").alias("b"), F.col("rank").alias("r"), "words")
    both = lines.join(taken, lines["source"].eqNullSafe(F.col("s")) & (lines["bucket"] == F.col("b")) & (lines["rank"] == F.col("r")), "left")
    account = both.select("doc_id", "size", "source", "source_size", "target", F.coalesce("words", F.lit(0)).alias("taken"))
    return mixed, account


def mixed_documents(docs: DataFrame, block_words: int = BLOCK_WORDS) -> DataFrame:
    """``docs (doc_id, source, text, ...)`` in the mix, with its columns: a row for each piece that a slot's block takes.

    ``text`` is the whole text where the block holds the whole document, else the piece's words with the white space
    before each; ``n_chars``, if it is a column, is that text's length; other columns are the document's. So a
    source's words are its target rounded down. Rows are dealt to partitions by hash of the document and sorted
    there by slot, so every partition is a fair share of the mix in its order. Documents of size 0 hold nothing to
    take and are left out. Equal rows stand at ranks of their own and each is taken.
    """
    mixed, _ = mix(docs, block_words)
    # The rows travel as one column, so that no name of theirs can clash.
    key = lambda d, t, s: F.xxhash64(d, t, s)  # noqa: E731  one key that is never null, so that texts are shuffled once
    rows = docs.select(F.struct("*").alias("row"), F.col("doc_id").cast("bigint").alias("d"), F.xxhash64("text").alias("t"), F.col("source").alias("s")).withColumn("key", key("d", "t", "s")).dropDuplicates(["key", "d", "t", "s"])
    same = F.col("doc_id").eqNullSafe(F.col("d")) & (F.col("h") == F.col("t")) & F.col("source").eqNullSafe(F.col("s"))
    n = int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    pieces = mixed.withColumn("key", key("doc_id", "h", "source")).withColumnRenamed("key", "of")
    joined = pieces.join(rows.repartition(n, "key"), (F.col("of") == F.col("key")) & same)
    words = F.regexp_extract_all("row.text", F.lit(rf"([{SPACE}]*{WORD})"), F.lit(1))
    piece = F.array_join(F.slice(words, (F.col("first_word") + 1).cast("int"), F.col("n_words").cast("int")), "")
    text = F.when(F.col("n_words") == F.col("size"), F.col("row.text")).otherwise(piece)
    out = joined.select("slot", "row", text.alias("text")).sortWithinPartitions("slot")
    kinds = dict(docs.dtypes)
    made = {"text": F.col("text")} | ({"n_chars": F.length("text").cast(kinds["n_chars"])} if "n_chars" in kinds else {})
    return out.select(*[made.get(c, F.col("row").getField(c)).alias(c) for c in docs.columns])
