"""Document fingerprints: bottom-k sketches of word-shingle hashes.

A sketch holds the k smallest distinct 64-bit hashes of a document's shingles. Sketches of parts merge into the
sketch of the whole, and two of them estimate resemblance, containment and distinct shingle counts.
"""

from __future__ import annotations

import base64
import hashlib
import json
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from undertow.llm.shared import only, sliced

WORDS = 5
K = 256
#: Ranges of doc_id; their cuts and first rows' ids are on the driver and in every task.
MOST_RANGES = 1 << 16
_MULTIPLIER = np.uint64(0x9E3779B97F4A7C15)


class _WordHashes(dict):
    """XXH64 digests of words; forgets all when it has grown too large."""

    def __missing__(self, word: bytes) -> bytes:
        if len(self) > 300_000:
            self.clear()
        self[word] = digest = xxhash.xxh64_digest(word)
        return digest


_words = _WordHashes()


def _mixed(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> np.uint64(31))) * np.uint64(0xBF58476D1CE4E5B9)
    return h ^ (h >> np.uint64(29))


def shingle_hashes(text: str | None, words: int = WORDS) -> np.ndarray:
    """One 64-bit hash for each shingle of ``words`` words (A-Z lower-cased); fewer words: the whole sequence."""
    tokens = (text or "").encode().lower().split()
    if not tokens:
        return np.zeros(0, np.uint64)
    h = np.frombuffer(b"".join(map(_words.__getitem__, tokens)), ">u8").astype(np.uint64)
    width = min(words, len(h))
    n = len(h) - width + 1
    rolled = np.full(n, width, np.uint64)
    for j in range(width):
        rolled = _mixed(rolled * _MULTIPLIER + h[j : j + n])
    return rolled


def sketch(hashes: np.ndarray, k: int = K) -> np.ndarray:
    """The k smallest distinct hashes in ascending order."""
    if len(hashes) > 16 * k:
        low = np.unique(np.partition(hashes, 8 * k)[: 8 * k])
        if len(low) >= k:
            return low[:k]
    return np.unique(hashes)[:k]


def merge(sketches: Iterable[np.ndarray], k: int = K) -> np.ndarray:
    """The sketch of the union of the sets behind ``sketches``."""
    parts = list(sketches)
    return np.unique(np.concatenate(parts))[:k] if parts else np.zeros(0, np.uint64)


def resemblance(a: np.ndarray, b: np.ndarray, k: int = K) -> float:
    """Estimated Jaccard similarity; two empty sets are alike (1), one empty set is like nothing (0)."""
    union = merge((a, b), k)
    if not len(union):
        return 1.0
    both = np.intersect1d(a, b, assume_unique=True)
    return float((both <= union[-1]).sum() / len(union))


def distinct_count(a: np.ndarray, k: int = K) -> float:
    """Estimated number of distinct shingles; exact below k."""
    return float(len(a)) if len(a) < k else (k - 1) * 2.0**64 / (float(a[k - 1]) + 1)


def containment(a: np.ndarray, b: np.ndarray, k: int = K) -> float:
    """Estimated share of a's shingles that b has; an empty a is contained in all."""
    size = distinct_count(a, k)
    if not size:
        return 1.0
    return min(1.0, resemblance(a, b, k) * distinct_count(merge((a, b), k), k) / size)


def to_text(a: np.ndarray) -> str:
    return base64.b64encode(a.astype(">u8").tobytes()).decode()


def from_text(s: str) -> np.ndarray:
    return np.frombuffer(base64.b64decode(s), ">u8").astype(np.uint64)


def fingerprints(docs: DataFrame, words: int = WORDS, k: int = K) -> DataFrame:
    """``docs (doc_id, text, ...)`` -> ``doc_id, fingerprint, n_shingles`` (estimated distinct), row by row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        only("fingerprints", _words.clear)
        for batch in sliced(batches):
            got = [sketch(shingle_hashes(t, words), k) for t in batch["text"].to_pylist()]
            yield pa.RecordBatch.from_arrays([batch["doc_id"], pa.array(map(to_text, got), pa.string()), pa.array([distinct_count(a, k) for a in got], pa.float64())], ["doc_id", "fingerprint", "n_shingles"])

    return docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), "text").mapInArrow(run, "doc_id bigint, fingerprint string, n_shingles double")


def merged(prints: DataFrame, by: str, k: int = K) -> DataFrame:
    """``prints (by, fingerprint)`` -> ``by, fingerprint``: the sketch of each group's union. Partitions merge their
    own rows first, so a group of any size arrives as one sketch for each partition."""

    def local(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[str, np.ndarray] = {}
        for batch in batches:
            for key, s in zip(batch["k"].to_pylist(), batch["fingerprint"].to_pylist(), strict=True):
                held[key] = merge((held[key], from_text(s)), k) if key in held else from_text(s)
            if len(held) > 20_000:
                yield give(held)
                held = {}
        yield give(held)

    def give(held: dict) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(list(held), pa.string()), pa.array([to_text(x) for x in held.values()], pa.string())], ["k", "fingerprint"])

    keyed = prints.select(F.col(by).cast("string").alias("k"), "fingerprint").where("fingerprint is not null")
    partly = keyed.mapInArrow(local, "k string, fingerprint string")
    n = int(prints.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    kind = prints.schema[by].dataType
    return partly.repartition(n, "k").mapInArrow(local, "k string, fingerprint string").groupBy("k").agg(F.collect_list("fingerprint").alias("parts")).mapInArrow(
        lambda batches: (pa.RecordBatch.from_arrays([b["k"], pa.array([to_text(merge(map(from_text, x), k)) for x in b["parts"].to_pylist()], pa.string())], ["k", "fingerprint"]) for b in batches), "k string, fingerprint string"
    ).select(F.col("k").cast(kind).alias(by), "fingerprint")


def edited_pairs(docs: DataFrame, words: int = WORDS, k: int = K, rows_a_block: int = 2048) -> DataFrame:
    """Each text, its fingerprint, and those of an edited text and of the next document by descending doc_id.

    ``docs (doc_id, text, ...)`` -> ``doc_id, n_chars, edited_sha256, fingerprint, edited_fingerprint,
    near_edited, near_next``. The edited text has its last floor(n_chars/3) code points replaced by the first as
    many (or all) of the next document; after the last document comes the first. Null text counts as empty;
    equal doc_ids follow the order of their texts' hash, null doc_ids come last; a lone document is its own next.

    Documents are dealt to ranges of doc_id of about ``rows_a_block`` rows (at most ``MOST_RANGES`` ranges), sorted there
    and streamed; the first row of each range also goes, as a copy, to the range before it. So texts are
    shuffled once, and a task holds one batch and one document more.
    """
    spark = docs.sparkSession
    keyed = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"))
    n = keyed.count()
    shuffle = int(spark.conf.get("spark.sql.shuffle.partitions"))
    blocks = max(1, min(MOST_RANGES, max(n // rows_a_block, min(shuffle, n // 64))))
    cuts = sorted({c for c in keyed.agg(F.percentile_approx("doc_id", [i / blocks for i in range(1, blocks)] or [0.5], max(20_000, 10 * blocks))).first()[0] or []}, reverse=True)
    place = F.lit(0) if not cuts else F.when(F.col("doc_id").isNull(), len(cuts)).otherwise(_range_of(cuts))
    placed = keyed.withColumn("block", place.cast("int"))
    heads = {r[0]: r[1] for r in placed.groupBy("block").agg(F.max("doc_id")).collect()}
    filled = sorted(heads)
    before = {b: filled[i - 1] for i, b in enumerate(filled)}
    pairs = [(heads[b], b, before[b]) for b in filled]
    local = spark.createDataFrame(pairs, "head bigint, at int, copy_to int")
    joined = placed.join(F.broadcast(local), (F.col("block") == F.col("at")) & F.col("doc_id").eqNullSafe(F.col("head")), "left")
    dealt = joined.select("doc_id", "text", F.explode(F.when(F.col("copy_to").isNull(), F.array(F.struct(F.col("block").alias("b"), F.lit(False).alias("is_copy")))).otherwise(F.array(F.struct(F.col("block").alias("b"), F.lit(False).alias("is_copy")), F.struct(F.col("copy_to").alias("b"), F.lit(True).alias("is_copy"))))).alias("to"))
    dealt = dealt.select("doc_id", "text", "to.b", "to.is_copy", F.xxhash64("text").alias("h"))
    sorted_blocks = dealt.repartitionById(len(cuts) + 1, F.col("b")).sortWithinPartitions("b", "is_copy", F.col("doc_id").desc_nulls_last(), "h", "text").select("doc_id", "text", "b", "is_copy")
    names = ["doc_id", "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", "near_edited", "near_next"]
    kinds = [pa.int64(), pa.int64(), pa.string(), pa.string(), pa.string(), pa.float64(), pa.float64()]

    def finish(doc, text: str, mine: np.ndarray, after: str, theirs: np.ndarray) -> tuple:
        cut = len(text) // 3
        edited = text[: len(text) - cut] + after[:cut] if cut else text
        other = sketch(shingle_hashes(edited, words), k) if cut else mine
        return doc, len(text), hashlib.sha256(edited.encode()).hexdigest(), to_text(mine), to_text(other), resemblance(mine, other, k), resemblance(mine, theirs, k)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        only("fingerprints", _words.clear)
        held, ended = None, None
        for batch in batches:
            out = []
            for i in range(batch.num_rows):
                doc, text, block, is_copy = batch["doc_id"][i].as_py(), batch["text"][i].as_py(), batch["b"][i].as_py(), batch["is_copy"][i].as_py()
                if is_copy and block == ended:
                    continue
                mine = sketch(shingle_hashes(text, words), k)
                if held is not None:
                    out.append(finish(*held, text, mine))
                held = None if is_copy else (doc, text, mine)
                ended = block if is_copy else ended
                if len(out) >= 500:
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out, strict=True), kinds, strict=True)], names)
                    out = []
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out, strict=True), kinds, strict=True)], names)

    return sorted_blocks.mapInArrow(run, "doc_id bigint, n_chars bigint, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double")


def _range_of(cuts: list[int], few: int = 256) -> Column:
    """How many of the descending ``cuts`` lie at or above doc_id: by a balanced tree of comparisons the group of ``few``
    cuts, by a filter the place in the group."""
    groups = [cuts[i : i + few] for i in range(0, len(cuts), few)]

    def tree(lo: int, hi: int) -> Column:
        if lo == hi:
            return F.lit(lo)
        mid = (lo + hi) // 2
        return F.when(F.col("doc_id") <= groups[mid][-1], tree(mid + 1, hi)).otherwise(tree(lo, mid))

    group = tree(0, len(groups) - 1)
    mine = F.element_at(F.from_json(F.lit(json.dumps(groups)), "array<array<bigint>>"), group + 1)
    return group * few + F.size(F.filter(mine, lambda cut: F.col("doc_id") <= cut))
