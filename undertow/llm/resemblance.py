"""Resemblance of whole texts: the share of common word shingles among all those of two. ``simhash`` proposes the
pairs."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from undertow.llm.shared import materialise, only, sliced

SEED = 42

def shingles(text: str | None, words: int = 5) -> np.ndarray:
    """Sorted XXH64 values of the different shingles of a whole text, its words as ``simhash.fingerprint`` takes
    them (fewer than ``words`` words: the whole sequence). No words: none."""
    tokens = (text or "").encode().lower().split()
    if not tokens:
        return np.zeros(0, np.uint64)
    joined = b" ".join(tokens)
    width = min(words, len(tokens))
    ends = np.cumsum(np.fromiter(map(len, tokens), np.int64, len(tokens)) + 1) - 1
    starts = np.concatenate([[0], ends[:-1] + 1])[: len(tokens) - width + 1].tolist()
    hash_of = xxhash.xxh64_intdigest
    found = (hash_of(joined[s:e], SEED) for s, e in zip(starts, ends[width - 1 :].tolist(), strict=True))
    return np.unique(np.fromiter(found, np.uint64, len(starts)))


def digest(found: np.ndarray) -> int:
    return xxhash.xxh64_intdigest(found.tobytes(), SEED)


def _sets(column: pa.Array) -> list[np.ndarray]:
    return [np.frombuffer(x, np.uint64) for x in column.to_pylist()]


def signed(x: list[int] | np.ndarray) -> pa.Array:
    return pa.array(np.asarray(x, np.uint64).view(np.int64))


def sets_of(docs: DataFrame, wanted: DataFrame, words: int) -> DataFrame:
    """``cls, set`` for ``wanted (cls, rep)``, made again from the text of a row ``rep``."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        only("simhash", lambda: None)
        for b in sliced(batches, rows=250):
            got = [(c, s.tobytes()) for c, t in zip(b["cls"].to_pylist(), b["text"].to_pylist(), strict=True) if digest(s := shingles(t, words)) == c % 2**64]
            yield pa.RecordBatch.from_arrays([pa.array([c for c, _ in got], pa.int64()), pa.array([s for _, s in got], pa.binary())], ["cls", "set"])

    rows = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), "text")
    joined = rows.join(wanted, rows["doc_id"].eqNullSafe(wanted["rep"])).select("cls", "text")
    # A class has more rows here only where a doc_id repeats or is null.
    return joined.mapInArrow(run, "cls bigint, set binary").dropDuplicates(["cls"])


def _alike(common: np.ndarray | int, n: np.ndarray | int, m: int, least: float) -> np.ndarray | bool:
    return common >= least * (n + m - common) - 1e-9


def checked(pairs: DataFrame, sets: DataFrame, least: float) -> DataFrame:
    """Those of ``pairs (a, b)`` whose sets resemble each other."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in sliced(batches, "sa", 250):
            keep = [bool(_alike(len(np.intersect1d(x, y, True)), len(x), len(y), least)) for x, y in zip(_sets(batch["sa"]), _sets(batch["sb"]), strict=True)]
            yield pa.RecordBatch.from_arrays([batch["a"], batch["b"]], ["a", "b"]).filter(pa.array(keep, pa.bool_()))

    x, y = sets.select(F.col("cls").alias("a"), F.col("set").alias("sa")), sets.select(F.col("cls").alias("b"), F.col("set").alias("sb"))
    return pairs.join(y, "b").join(x, "a").select("a", "b", "sa", "sb").mapInArrow(run, "a bigint, b bigint")


def _cell(table: pa.Table, least: float) -> tuple[np.ndarray, np.ndarray]:
    """Edges between members of a cell that are in different trees (``root``) and resemble each other, enough of
    them to connect all that do."""
    sets, ids, (_, root) = _sets(table["set"].combine_chunks()), table["cls"].to_numpy(), np.unique(table["root"].to_numpy(), return_inverse=True)
    sizes = np.array([len(s) for s in sets])
    _, at = np.unique(np.concatenate(sets), return_inverse=True)
    begins, a, b = np.cumsum(sizes) - sizes, [], []
    mark = np.zeros(at.max() + 1, bool)
    for i in range(len(sets)):
        if (root == root[i]).all():
            break
        mine = at[begins[i] : begins[i] + sizes[i]]
        mark[mine] = True
        common = np.add.reduceat(mark[at], begins, dtype=np.int64)
        mark[mine] = False
        near = _alike(common, sizes, sizes[i], least) & (root != root[i])
        for r in np.unique(root[near]):
            a.append(ids[i])
            b.append(ids[np.nonzero(near & (root == r))[0][0]])
        root[np.isin(root, root[near])] = root[i]
    return np.array(a, np.int64), np.array(b, np.int64)


def across(members: DataFrame, trees: DataFrame, sets: DataFrame, least: float, block: int = 512) -> DataFrame:
    """``members (k, cls)`` of groups, ``trees (cls, root)``, ``sets (cls, set)`` -> ``(a, b)``: edges between members of
    one group in different trees, enough to connect all that resemble each other. Groups in one tree cost nothing;
    of the others every pair of blocks of about ``block`` members is one task."""
    placed = materialise(members.join(trees, "cls", "left").select("k", "cls", F.coalesce("root", "cls").alias("root")), "placed")
    mixed = placed.groupBy("k").agg(F.min("root").alias("lo"), F.max("root").alias("hi"), F.count("*").alias("n")).where("lo <> hi").select("k", F.ceil(F.col("n") / block).cast("int").alias("blocks"))
    part = F.pmod(F.xxhash64("cls"), F.col("blocks")).cast("int")
    other = F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("other")
    dealt = placed.join(mixed, "k").withColumn("part", part).select("k", "cls", "root", "blocks", "part", other).where("blocks = 1 or part <> other")
    dealt = dealt.select("k", F.least("part", "other").alias("lo"), F.greatest("part", "other").alias("hi"), "cls", "root")

    def solve(table: pa.Table) -> pa.Table:
        return pa.table(dict(zip("ab", _cell(table, least), strict=True)))

    return dealt.join(sets, "cls").groupBy("k", "lo", "hi").applyInArrow(solve, "a bigint, b bigint")
