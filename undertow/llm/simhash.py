"""SimHash near-duplicates by covering locality-sensitive hashing.

Two fingerprints within ``radius`` bits agree on at least one of some ``2**(radius+1)`` structured bit masks, so
a search that joins on the masked values misses no pair. Bit i carries a vector m(i) over GF(2) of radius+1
dimensions; the mask of a non-zero vector v keeps the bits with <m(i), v> = 1. For at most ``radius`` differing
bits some v is orthogonal to all their vectors, and its mask hides them all. For wide radii a fingerprint is cut into
parts, and each part has masks for its share of the radius.

``near_duplicates`` links fingerprints by their bits alone. ``near_copies`` takes the pairs of a wide radius as
candidates and lets the whole shingle sets decide.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from undertow.llm import resemblance
from undertow.llm.shared import components, freed, materialise, new_path, only, sliced, small, smallest_reachable, spread, unused

BITS = 64
SEED = 42
#: The candidates of ``near_copies``: all pairs within RADIUS bits, by masks over PARTS parts of the fingerprint, and
#: those of up to BEYOND bits more that share a masked value too.
RADIUS = 13
PARTS = 2
BEYOND = 2
#: SimHashes besides the fingerprint that candidates must agree in.
WIDE = 3
#: Members of a run that are compared by shifting, and the most that are compared at all.
SMALL = 256
HELD = 1 << 13
#: Rounds in which masked rows are dealt out: shuffle files are deleted after each.
ROUNDS = 14
_NEXT = np.uint64(0x9E3779B97F4A7C15)


def fingerprint(text: str | None, words: int = 4) -> int:
    """SimHash of a whole text: its ``[^\\x20\\x09-\\x0D]+`` words, A-Z lower-cased, in shingles of ``words``
    words, repeats included (fewer words: the whole sequence). A bit is 1 if it is set in over half of the
    shingles' XXH64 (seed 42). No words: 0."""
    tokens = (text or "").encode().lower().split()
    if not tokens:
        return 0
    joined = b" ".join(tokens)
    width = min(words, len(tokens))
    ends = np.cumsum(np.fromiter(map(len, tokens), np.int64, len(tokens)) + 1) - 1
    starts = np.concatenate([[0], ends[:-1] + 1])[: len(tokens) - width + 1].tolist()
    ends = ends[width - 1 :].tolist()
    hash_of = xxhash.xxh64_digest
    n, ones = len(starts), np.zeros(BITS, np.int64)
    for i in range(0, n, 65_536):
        digests = b"".join([hash_of(joined[s:e], SEED) for s, e in zip(starts[i : i + 65_536], ends[i : i + 65_536], strict=True)])
        ones += np.unpackbits(np.frombuffer(digests, np.uint8).reshape(-1, 8), axis=1).sum(axis=0, dtype=np.int64)
    return int.from_bytes(np.packbits(ones * 2 > n).tobytes(), "big")


def masks(radius: int, bits: int = BITS) -> list[int]:
    """``2**(radius+1) - 1`` masks over the lowest ``bits`` bits. Bit i's vector is a 1, i's binary digits, and sums of
    products of two digits, which keeps the masks' weights near ``bits / 2``. The first mask, of
    the vector (1, 0, 0, ...), keeps every bit: it hides no difference, and searches among different values skip it."""
    digits = max(1, (bits - 1).bit_length())
    forms = [[((k + j) % digits, (k + j + 1 + k // digits) % digits) for j in range(0, digits - 1, 2)] for k in range(radius)]

    def vector(i: int) -> int:
        d = [i >> k & 1 for k in range(digits)]
        values = [1, *d, *(sum(d[x] & d[y] for x, y in form) & 1 for form in forms)]
        return sum(v << k for k, v in enumerate(values[: radius + 1]))

    vectors = [vector(i) for i in range(bits)]
    return [sum(1 << i for i in range(bits) if (vectors[i] & v).bit_count() & 1) for v in range(1, 1 << (radius + 1))]


def part_masks(radius: int, parts: int) -> list[int]:
    """Masks over ``parts`` equal parts of a fingerprint, one part each: of ``radius`` differing bits some part has at
    most ``radius // parts``."""
    bits = BITS // parts
    return [m << bits * i for i in range(parts) for m in masks(radius // parts, bits)[1:]]


def signed(x: int) -> int:
    return x - (1 << 64) if x >= 1 << 63 else x


def fingerprints(docs: DataFrame, words: int = 4) -> DataFrame:
    """``docs (doc_id, text, ...)`` -> ``(doc_id bigint, fp bigint)``, one row for each row. Null text counts as empty."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        only("simhash", lambda: None)
        for b in sliced(batches):
            fps = np.array([fingerprint(t, words) for t in b["text"].to_pylist()], np.uint64).view(np.int64)
            yield pa.RecordBatch.from_arrays([b["doc_id"], pa.array(fps)], ["doc_id", "fp"])

    return docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), "text").mapInArrow(run, "doc_id bigint, fp bigint")


def _distance(a: Column | str, b: Column | str) -> Column:
    return F.bit_count(F.col(a).bitwiseXOR(F.col(b)) if isinstance(a, str) else a.bitwiseXOR(b))


def _forest(x: np.ndarray, y: np.ndarray | None, radius: int) -> tuple[np.ndarray, np.ndarray]:
    """A spanning forest of the pairs within ``radius``: in ``x``, or between ``x`` and ``y``. Work goes by rows
    of a bounded square, and only ends that are not yet in one tree are kept."""
    other = x if y is None else y
    a, b = [], []
    for i in range(0, len(x), 512):
        near = np.bitwise_count(x[i : i + 512, None].view(np.uint64) ^ other[None, :].view(np.uint64)) <= radius
        p, q = np.nonzero(near)
        u, v = x[i + p], other[q]
        keep = u < v if y is None else u != v
        if keep.any():
            node, root = smallest_reachable(u[keep], v[keep])
            a.append(node[node != root])
            b.append(root[node != root])
    if not a:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    node, root = smallest_reachable(np.concatenate(a), np.concatenate(b))
    return node[node != root], root[node != root]


def links(fps: DataFrame, radius: int = 4, block: int = 2048) -> DataFrame:
    """Distinct ``fps (fp bigint)`` -> ``(a, b)``: edges between values that differ in at most ``radius`` bits,
    enough of them to connect whatever is reachable by such pairs.

    A bucket is one masked value in one table. Its size and ends come from a partial aggregate; two members are
    compared in place. Larger buckets are dealt out in blocks of about ``block`` members, and a task gets a pair
    of blocks and returns a spanning forest, never all pairs.
    """
    keyed = fps.select("fp", F.posexplode(F.lit([signed(m) for m in masks(radius)[1:]])).alias("t", "mask")).select("t", F.expr("fp & mask").alias("key"), "fp")
    buckets = materialise(keyed.groupBy("t", "key").agg(F.count("*").alias("n"), F.min("fp").alias("a"), F.max("fp").alias("b")).where("n > 1"), "buckets")
    pairs = buckets.where((F.col("n") == 2) & (_distance("a", "b") <= radius)).select("a", "b")
    large = buckets.where("n > 2").select("t", "key", F.ceil(F.col("n") / block).cast("int").alias("blocks"))
    part = F.pmod(F.xxhash64("fp"), F.col("blocks")).cast("int")
    members = keyed.join(large, ["t", "key"]).withColumn("part", part)
    dealt = members.select("t", "key", "part", "fp", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("other")).select(
        F.xxhash64("t", "key", F.least("part", "other"), F.greatest("part", "other")).alias("cell"), "t", "key", F.least("part", "other").alias("lo"), F.greatest("part", "other").alias("hi"), "part", "fp"
    )

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[np.ndarray] | None = None

        def solve(columns: list[np.ndarray]) -> pa.RecordBatch:
            change = np.any([c[1:] != c[:-1] for c in columns[:4]], axis=0)
            edges = np.concatenate([[0], np.nonzero(change)[0] + 1, [len(columns[0])]])
            a, b = [], []
            _, _, lo, hi, part, fp = columns
            for s, e in zip(edges[:-1], edges[1:], strict=True):
                same = lo[s] == hi[s]
                first = part[s:e] == lo[s]
                x, y = _forest(fp[s:e], None, radius) if same else _forest(fp[s:e][first], fp[s:e][~first], radius)
                a.append(x)
                b.append(y)
            return pa.RecordBatch.from_arrays([pa.array(np.concatenate(a)), pa.array(np.concatenate(b))], ["a", "b"])

        for batch in batches:
            new = [batch[k].to_numpy(zero_copy_only=False) for k in ("t", "key", "lo", "hi", "part", "fp")]
            if not len(new[0]):
                continue
            columns = [np.concatenate(x) for x in zip(held, new, strict=True)] if held else new
            change = np.nonzero(np.any([c[1:] != c[:-1] for c in columns[:4]], axis=0))[0]
            cut = change[-1] + 1 if len(change) else 0
            held = [c[cut:] for c in columns]
            if cut:
                yield solve([c[:cut] for c in columns])
        if held is not None:
            yield solve(held)

    n = int(fps.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    sorted_cells = dealt.repartition(n, "cell").sortWithinPartitions("t", "key", "lo", "hi").drop("cell")
    return pairs.union(sorted_cells.mapInArrow(run, "a bigint, b bigint"))


def near_duplicates(docs: DataFrame, words: int = 4, radius: int = 4) -> DataFrame:
    """``docs (doc_id, text, ...)`` -> ``doc_id, fingerprint, component_id``, one row for each row.

    Fingerprints link at ``radius`` or fewer differing bits; ``component_id`` is the smallest doc_id reachable,
    itself included. Equal fingerprints are one class, however many rows have them, and only classes are
    searched. Null or empty text: fingerprint zero, linked like any other. A null doc_id keeps its row and never
    names a component unless its component has no other. Repeated rows each stay. No rows: no rows.
    """
    fps = materialise(spread(docs.select("doc_id", "text")).transform(lambda d: fingerprints(d, words)), "simhash")
    classes = materialise(fps.groupBy("fp").agg(F.min("doc_id").alias("rep")), "classes")
    found = components(links(classes.select("fp"), radius))
    rooted = classes.join(found, classes["fp"] == found["node"], "left").select("fp", "rep", F.coalesce("root", "fp").alias("root"))
    rooted = materialise(rooted, "rooted")
    least = materialise(rooted.groupBy("root").agg(F.min("rep").alias("component_id")), "least")
    named = materialise(rooted.join(least, "root").select("fp", "component_id"), "named")
    return fps.join(named, "fp").select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def _simhashes(found: np.ndarray) -> list[int]:
    """Four SimHashes of a shingle set from four hashes of each shingle, as signed numbers."""
    out, h = [], found
    for _ in range(1 + WIDE):
        ones = np.zeros(BITS, np.int64)
        for i in range(0, len(h), 65_536):
            ones += np.unpackbits(h[i : i + 65_536].astype(">u8").view(np.uint8).reshape(-1, 8), axis=1).sum(axis=0, dtype=np.int64)
        out.append(int.from_bytes(np.packbits(ones * 2 > len(found)).tobytes(), "big", signed=True))
        h = (h ^ h >> np.uint64(32)) * _NEXT
        h ^= h >> np.uint64(29)
    return out


def _classes(docs: DataFrame, words: int) -> DataFrame:
    """``doc_id, t, cls, fp, w0, w1, w2``: a hash of each row's text, the digest of its shingle set and the set's
    SimHashes; none of an empty set."""
    names = ["doc_id", "t", "cls", "fp", *[f"w{i}" for i in range(WIDE)]]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        only("simhash", lambda: None)
        for b in sliced(batches):
            sets = [resemblance.shingles(t, words) for t in b["text"].to_pylist()]
            columns = zip(*[_simhashes(x) if len(x) else (None,) * (1 + WIDE) for x in sets], strict=True)
            yield pa.RecordBatch.from_arrays([b["doc_id"], b["t"], resemblance.signed([resemblance.digest(x) for x in sets]), *[pa.array(c, pa.int64()) for c in columns]], names)

    return docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.xxhash64("text").alias("t"), "text").mapInArrow(run, ", ".join(f"{x} bigint" for x in names))


def _run_pairs(k: np.ndarray, cls: np.ndarray, fp: np.ndarray, wide: list[np.ndarray], table: list[int], near: int, limit: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Candidates in one stretch of whole runs of equal ``k``, sorted: two ends and whether they stand for a dense run.
    Members are close within ``near`` bits of ``fp`` and ``limit`` bits of ``wide`` in all.

    A run whose close pairs hold no cycle gives them, each under the first mask that hides its difference. Another
    run is dense: each member with a close one gives one pair, with the least of those close to it.
    """
    edges = np.concatenate([[0], np.nonzero(k[1:] != k[:-1])[0] + 1, [len(k)]])
    sizes = np.diff(edges)
    run_of = np.repeat(np.arange(len(sizes)), sizes)
    left = np.repeat(edges[1:], sizes) - np.arange(len(k)) - 1  # members of the run behind each
    bits, hidden = fp.view(np.uint64), np.array(table, np.uint64)
    x, y = [], []
    at = np.nonzero((left > 0) & (sizes[run_of] <= SMALL))[0]
    step = 1
    while len(at):
        close = at[np.bitwise_count(bits[at] ^ bits[at + step]) <= near]
        x.append(close)
        y.append(close + step)
        step += 1
        at = at[left[at] >= step]
    for i in np.nonzero(sizes > SMALL)[0].tolist():
        s, e = int(edges[i]), int(edges[i + 1])
        for j in range(s, e, 512):
            stop = min(e, j + 512)
            p, q = np.nonzero(np.bitwise_count(bits[j:stop, None] ^ bits[None, s:stop]) <= near)
            later = j + p > s + q
            x.append(s + q[later])
            y.append(j + p[later])
    x, y = (np.concatenate([np.zeros(0, np.int64), *v]) for v in (x, y))
    if wide:
        alike = sum(np.bitwise_count(w[x] ^ w[y]).astype(np.int64) for w in (w.view(np.uint64) for w in wide)) <= limit
        x, y = x[alike], y[alike]
    members = np.bincount(run_of[np.unique(np.concatenate([x, y]))], minlength=len(sizes))
    dense = (np.bincount(run_of[x], minlength=len(sizes)) >= np.maximum(members, 1))[run_of[x]]
    a, b = x[~dense], y[~dense]
    first = np.argmax(((bits[a] ^ bits[b])[:, None] & hidden[None, :]) == 0, axis=1) == k[a] >> 32
    a, b = a[first], b[first]
    ends, others = np.concatenate([x[dense], y[dense]]), np.concatenate([y[dense], x[dense]])
    order = np.lexsort((cls[others], ends))
    ends, others = ends[order], others[order]
    one = np.append(True, ends[1:] != ends[:-1])[: len(ends)]
    ends, others = cls[ends[one]], cls[others[one]]
    return np.concatenate([cls[a], ends]), np.concatenate([cls[b], others]), np.arange(len(a) + len(ends)) >= len(a)


def _masked(classes: DataFrame, radius: int, parts: int, wide: list[str], which: range | None = None) -> DataFrame:
    """``k, cls, fp`` and ``wide``: for each mask, or each of the numbers ``which``, a row for each class, ``k`` being the
    mask's number and the masked value."""
    table, width = part_masks(radius, parts), BITS // parts
    if width > 32:
        raise ValueError("a masked value must fit 32 bits: use two parts or more")
    each, which = len(table) // parts, which or range(len(table))
    dealt = classes.where("fp is not null").select("cls", "fp", *wide, F.posexplode(F.lit([signed(table[i]) for i in which])).alias("t", "mask")).withColumn("t", F.col("t") + which.start)
    value = F.expr(f"shiftrightunsigned(fp & mask, cast({width} * (t div {each}) as int))")
    return dealt.select((F.shiftleft(F.col("t").cast("bigint"), 32) + value).alias("k"), "cls", "fp", *wide)


def candidates(classes: DataFrame, radius: int, parts: int, near: int, wide: list[str] | None = None, limit: int = 0, which: range | None = None) -> DataFrame:
    """``classes (cls, fp)`` -> ``(a, b, dense)``: pairs of classes whose fingerprints differ in at most ``near`` bits and
    share a masked value, which all within ``radius`` bits do. With ``wide``, columns of other SimHashes, only those that
    differ in at most ``limit`` bits of these. Of a ``dense`` run not all pairs come, but enough to
    connect its members; what they connect is to be searched in full.

    A run is the members of one masked value in one mask, all masks or those numbered ``which``. Runs are sorted by Spark
    and read as a stream; one of more than ``HELD`` members is dense, each of its members being paired with its first.
    """
    wide = wide or []
    table, keyed = part_masks(radius, parts), _masked(classes, radius, parts, wide, which)

    def given(a: np.ndarray, b: np.ndarray, dense: np.ndarray) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(np.minimum(a, b)), pa.array(np.maximum(a, b)), pa.array(dense)], ["a", "b", "dense"])

    def solved(columns: list[np.ndarray]) -> pa.RecordBatch:
        return given(*_run_pairs(*columns[:3], columns[3:], table, near, limit))

    names = ["k", "cls", "fp", *wide]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        only("simhash", lambda: None)
        held, long = [np.zeros(0, np.int64)] * len(names), None
        for batch in batches:
            new = [batch[n].to_numpy() for n in names]
            if long is not None:
                stop = int(np.searchsorted(new[0], long[0], "right"))
                yield given(np.full(stop, long[1]), new[1][:stop], np.ones(stop, bool))
                if stop == len(new[0]):
                    continue
                new, long = [c[stop:] for c in new], None
            columns = [np.concatenate(x) for x in zip(held, new, strict=True)]
            cut = int(np.searchsorted(columns[0], columns[0][-1])) if len(columns[0]) else 0
            if cut:
                yield solved([c[:cut] for c in columns])
            held = [c[cut:] for c in columns]
            if len(held[0]) > HELD:
                long = (held[0][0], held[1][0])
                yield given(np.full(len(held[1]) - 1, long[1]), held[1][1:], np.ones(len(held[1]) - 1, bool))
                held = [c[:0] for c in held]
        if len(held[0]):
            yield solved(held)

    n = int(classes.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return keyed.repartition(n, "k").sortWithinPartitions("k").mapInArrow(run, "a bigint, b bigint, dense boolean").where("a <> b")


def dealt_candidates(classes: DataFrame, radius: int, parts: int, near: int, wide: list[str], limit: int) -> DataFrame:
    """``candidates``, written, in rounds of masks: a round's masked rows, of which each class has hundreds, are
    off the disk before the next round's are dealt out."""
    spark, masked = classes.sparkSession, len(part_masks(radius, parts))
    path, ends = new_path(spark, "candidates"), [masked * i // ROUNDS for i in range(ROUNDS + 1)]
    for which in map(range, ends[:-1], ends[1:]):
        with freed(spark):
            candidates(classes, radius, parts, near, wide, limit, which).distinct().write.mode("append").parquet(path)
    return spark.read.schema("a bigint, b bigint, dense boolean").parquet(path)


def _links(docs: DataFrame, classes: DataFrame, words: int, least: float, radius: int, parts: int, block: int = 512) -> DataFrame:
    """``classes (cls, rep, fp, w0, ...)`` -> ``(a, b)``: edges between classes of a resemblance of ``least`` or more,
    enough of them to connect all candidates that have it.

    Candidates must also agree in their other SimHashes, four deviations allowed, before they count at all: chance
    alone brings unrelated texts within reach of one fingerprint, as the square of their number, and such pairs would
    connect most texts of a large table. What dense runs connect is a group of copies. Groups whose members are not yet
    in one tree of links are dealt out in blocks of about ``block`` members; a task gets a pair of blocks and compares
    the sets of members of different trees.
    """
    share = np.arccos(2 * least / (1 + least)) / np.pi
    limit = int(np.ceil(WIDE * BITS * share + 4 * np.sqrt(WIDE * BITS * share * (1 - share))))
    found = dealt_candidates(classes, radius, parts, radius + BEYOND, [f"w{i}" for i in range(WIDE)], limit)
    # Of what dense runs connect, one pair for each member: with the least of them.
    stars = components(found.where("dense").select("a", "b")).where("node <> root").select(F.col("root").alias("a"), F.col("node").alias("b"), F.lit(True).alias("dense"))
    pairs = materialise(found.where("not dense").union(materialise(stars, "stars")).groupBy("a", "b").agg(F.max("dense").alias("dense")), "pairs")
    groups = materialise(components(pairs.select("a", "b")), "groups")
    full = pairs.where("dense").select(F.col("a").alias("node")).join(groups, "node").select("root").distinct()
    members = materialise(groups.join(full, "root").select(F.col("root").alias("k"), F.col("node").alias("cls")), "members")
    alike = pairs.select("a", "b")
    ends = alike.select(F.explode(F.array("a", "b")).alias("cls")).distinct()
    wanted = small(materialise(classes.select("cls", "rep").join(ends, "cls"), "wanted"))
    sets = materialise(resemblance.sets_of(docs, wanted, words), "sets")
    edges = materialise(resemblance.checked(alike, sets, least), "links")
    trees = materialise(components(edges), "trees").select(F.col("node").alias("cls"), "root")
    return edges.union(resemblance.across(members, trees, sets, least, block))


def near_copies(docs: DataFrame, words: int = 5, least: float = 0.8, radius: int = RADIUS, parts: int = PARTS) -> DataFrame:
    """``docs (doc_id, text, ...)`` -> ``doc_id, t, component_id``, one row for each row; ``t`` is the text's
    ``xxhash64`` and ``component_id`` the smallest doc_id reachable by pairs of a resemblance of ``least`` or more, itself included.

    Candidates are the pairs that SimHash finds (``candidates``); a pair at 0.8 is further apart than the radius,
    and may then be missed, in one case of ten. Rows with the same shingles are one class. Null or empty texts
    are a class of their own. A null doc_id keeps its row and never names a component unless its component has no
    other. No rows: no rows.
    """
    rows = materialise(spread(docs.select("doc_id", "text")).transform(lambda d: _classes(d, words)), "shingles")
    first = [F.first(c).alias(c) for c in rows.columns if c not in ("doc_id", "t", "cls")]
    classes = materialise(rows.groupBy("cls").agg(F.min("doc_id").alias("rep"), *first), "classes")
    found = components(_links(docs, classes, words, least, radius, parts))
    rooted = classes.select("cls", "rep").join(found, classes["cls"] == found["node"], "left").select("cls", "rep", F.coalesce("root", "cls").alias("root"))
    rooted = materialise(rooted, "rooted")
    lowest = materialise(rooted.groupBy("root").agg(F.min("rep").alias("component_id")), "least")
    named = materialise(rooted.join(lowest, "root").select("cls", "component_id"), "named")
    return rows.select("doc_id", "t", "cls").join(named, "cls").select("doc_id", "t", "component_id")


def keep_one(docs: DataFrame, words: int = 5, least: float = 0.8) -> DataFrame:
    """``docs`` with one document of each group of near copies (see ``near_copies``), the one with the smallest
    doc_id; other columns as they are, whatever their names. Rows that repeat a doc_id count as one document and one
    row of them stays; where all of a group lack a doc_id, one row for each different text stays."""
    found = materialise(near_copies(docs, words, least), "named")
    key, text = unused(docs, "key"), unused(docs, "t")
    gone = small(materialise(found.where("doc_id is not null and doc_id <> component_id").select(F.col("doc_id").alias(key)).distinct(), "gone"))
    stays = docs.where("doc_id is not null").join(gone, docs["doc_id"].cast("bigint") == gone[key], "left_anti")
    # Rows travel whole only where a doc_id repeats.
    repeated = small(materialise(found.where("doc_id is not null").groupBy(F.col("doc_id").alias(key)).count().where("count > 1").select(key), "repeated"))
    same = stays["doc_id"].cast("bigint") == repeated[key]
    once = stays.join(repeated, same, "left_anti").unionByName(stays.join(repeated, same, "left_semi").dropDuplicates(["doc_id"]))
    # Texts of rows without a doc_id tell them apart.
    copies = found.where("doc_id is null and component_id is not null").select(F.col("t").alias(text)).distinct()
    nameless = docs.where("doc_id is null")
    nameless = nameless.join(copies, F.xxhash64(nameless["text"]) == copies[text], "left_anti").dropDuplicates(["text"])
    return once.unionByName(nameless)
