"""Indexes: points of disjoint or sliding windows, boxes of sliding windows, points of whole sequences; and how
their rows are laid out on disk."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from undertow.functions.features import FeatureSpec, window_features
from undertow.session import materialise
from undertow.sources.chunks import CHUNK, Sequences, chunks, entries_of

#: Chunks whose boxes are grown side by side.
GROUP = 128
Make = Callable[[str, int, int, np.ndarray], tuple[dict[str, np.ndarray], int]]


def _columns(spec: FeatureSpec, prefix: str = "f") -> str:
    return ", ".join(f"{prefix}{i} {spec.type}" for i in range(spec.size))


def over_chunks(parts: DataFrame, schema: str, make: Callable[[str, int, int, np.ndarray], dict[str, np.ndarray]]) -> DataFrame:
    """A row set for each chunk: ``make(sid, start_pos, own, values)`` gives columns without ``sid``."""
    names = [x.split()[0] for x in schema.split(", ")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for i in range(b.num_rows):
                sid = b["sid"][i].as_py()
                got = make(sid, b["start_pos"][i].as_py(), b["own"][i].as_py(), b["values"][i].values.to_numpy(zero_copy_only=False))
                n = len(next(iter(got.values())))
                if n:
                    yield pa.RecordBatch.from_arrays([pa.array([sid] * n, pa.string()) if k == "sid" else pa.array(got[k]) for k in names], names)

    return parts.select("sid", "start_pos", "own", "values").mapInArrow(run, schema)


def over_groups(parts: DataFrame, schema: str, make: Callable[[list[tuple[str, int, int, np.ndarray]]], list[dict[str, np.ndarray]]]) -> DataFrame:
    """The same for up to ``GROUP`` chunks at once: ``make`` gives a list of row sets, each with its ``sid`` if there is one."""
    names = [x.split()[0] for x in schema.split(", ")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for i in range(0, b.num_rows, GROUP):
                group = [(b["sid"][k].as_py(), b["start_pos"][k].as_py(), b["own"][k].as_py(), b["values"][k].values.to_numpy(zero_copy_only=False)) for k in range(i, min(i + GROUP, b.num_rows))]
                for got in make(group):
                    n = len(next(v for k, v in got.items() if k != "sid"))
                    if n:
                        yield pa.RecordBatch.from_arrays([pa.array([got[k]] * n, pa.string()) if k == "sid" else pa.array(got[k]) for k in names], names)

    return parts.select("sid", "start_pos", "own", "values").mapInArrow(run, schema)


def sliding_features(own: int, values: np.ndarray, spec: FeatureSpec) -> np.ndarray:
    """Points of the windows that begin at a chunk's own entries."""
    return window_features(values, np.arange(max(0, min(own, len(values) - spec.w + 1))), spec)


def _multiple(w: int) -> int:
    return w * max(1, CHUNK // w)


def build_point_index(seqs: Sequences, spec: FeatureSpec, value: str = "iv") -> DataFrame:
    """``sid, dw_off, f0...``: a point for each whole disjoint window; tails shorter than a window are dropped."""

    def make(sid: str, start: int, own: int, values: np.ndarray) -> dict[str, np.ndarray]:
        starts = np.arange(0, len(values) - spec.w + 1, spec.w)
        return {"dw_off": start + starts} | dict(zip(spec.names, window_features(values, starts, spec).T, strict=True))

    return over_chunks(chunks(seqs, 0, _multiple(spec.w), value), f"sid string, dw_off bigint, {_columns(spec)}", make)


def build_sliding_point_index(seqs: Sequences, spec: FeatureSpec, value: str = "iv") -> DataFrame:
    """``sid, off, f0...``: a point for the window at every position."""

    def make(sid: str, start: int, own: int, values: np.ndarray) -> dict[str, np.ndarray]:
        starts = np.arange(max(0, min(own, len(values) - spec.w + 1)))
        return {"off": start + starts} | dict(zip(spec.names, window_features(values, starts, spec).T, strict=True))

    return over_chunks(chunks(seqs, spec.w - 1, CHUNK, value), f"sid string, off bigint, {_columns(spec)}", make)


def axis_ranges(points: DataFrame, spec: FeatureSpec) -> tuple[np.ndarray, np.ndarray]:
    """Least and largest value on each axis; two numbers an axis come to the driver."""
    row = points.agg(*[F.min(n) for n in spec.names], *[F.max(n) for n in spec.names]).first()
    x = np.array([0.0 if v is None else float(v) for v in row])
    return x[: spec.size], x[spec.size :]


def sliding_ranges(seqs: Sequences, spec: FeatureSpec, value: str = "iv") -> tuple[np.ndarray, np.ndarray]:
    """``axis_ranges`` of all sliding windows, of which a row for each chunk is made instead of its points."""

    def make(sid: str, start: int, own: int, values: np.ndarray) -> dict[str, np.ndarray]:
        points = sliding_features(own, values, spec)
        ends = np.array([points.min(0), points.max(0)]) if len(points) else points
        return dict(zip(spec.names, ends.T, strict=True))

    return axis_ranges(over_chunks(chunks(seqs, spec.w - 1, CHUNK, value), _columns(spec), make), spec)


def build_box_index(seqs: Sequences, spec: FeatureSpec, fixed: int | None = None, eps_hat: float | None = None, value: str = "iv") -> DataFrame:
    """``sid, start_off, end_off, lo0..., hi0...``: boxes of consecutive sliding windows, ``fixed`` points each or
    grown while the estimated cost falls for a tolerance ``eps_hat`` in axes scaled to [0, 1). Each chunk begins a
    box of its own, which keeps every window in one box and costs a box a chunk at most."""
    from undertow.operators.boxes import fixed_ends, greedy_ends_of

    if (fixed is None) == (eps_hat is None):
        raise ValueError("give either a fixed number of points or an estimated tolerance")
    size = CHUNK if fixed is None else _multiple(fixed)
    ranges = None if eps_hat is None else sliding_ranges(seqs, spec, value)

    def make(group: list[tuple[str, int, int, np.ndarray]]) -> list[dict[str, np.ndarray]]:
        made = [(sid, start, sliding_features(own, values, spec)) for sid, start, own, values in group]
        made = [m for m in made if len(m[2])]
        ends_of = [[fixed_ends(len(points), fixed)] for _, _, points in made] if fixed else greedy_ends_of([m[2] for m in made], [eps_hat], *ranges)
        out = []
        for (sid, start, points), (ends,) in zip(made, ends_of, strict=True):
            firsts = np.concatenate([[0], ends[:-1]])
            lo, hi = np.minimum.reduceat(points, firsts), np.maximum.reduceat(points, firsts)
            box = {"sid": sid, "start_off": start + firsts, "end_off": start + ends - 1}
            out.append(box | {f"lo{i}": lo[:, i] for i in range(spec.size)} | {f"hi{i}": hi[:, i] for i in range(spec.size)})
        return out

    return over_groups(chunks(seqs, spec.w - 1, size, value), f"sid string, start_off bigint, end_off bigint, {_columns(spec, 'lo')}, {_columns(spec, 'hi')}", make)


def build_whole_index(vectors: DataFrame, spec: FeatureSpec, key: str, value: str) -> DataFrame:
    """``key, f0...``: a point for each whole sequence of length ``spec.w``, as column expressions."""
    basis = spec.basis()
    cols = []
    for i, name in enumerate(spec.names):
        weights = F.array(*[F.lit(float(x)) for x in basis[i]])
        cols.append(F.aggregate(F.zip_with(F.col(value), weights, lambda v, b: v.cast("double") * b), F.lit(0.0), lambda s, z: s + z).alias(name))
    return vectors.where(F.size(value) == spec.w).select(key, *cols)


def append_windows(index: DataFrame, seqs: Sequences, spec: FeatureSpec, from_pos: int) -> DataFrame:
    """``index`` and the points of the windows that begin at ``from_pos`` or later and are now complete. ``from_pos``
    begins a window; earlier entries need not be given again."""
    if (from_pos - 1) % spec.w:
        raise ValueError("new windows begin at a multiple of the window size")
    ahead = from_pos - 1
    fresh = build_point_index(entries_of(seqs).where(F.col("pos") > ahead).withColumn("pos", F.col("pos") - ahead), spec)
    return index.unionByName(fresh.withColumn("dw_off", F.col("dw_off") + ahead))


def cluster_index(index: DataFrame, spec: FeatureSpec, layout: str = "str", partitions: int | None = None) -> DataFrame:
    """``index`` in an order that keeps near points in the same files and row groups, so that bounds on its axes
    skip most of them: ``str`` (tiles of the first axis, then the second), ``zorder`` (interleaved bits of the
    first three) or ``grid`` (cells of the first two)."""
    n = partitions or int(index.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    if layout == "str":
        return index.repartitionByRange(n, "f0", "f1").sortWithinPartitions("f0", "f1")
    lo, hi = axis_ranges(index, spec)
    span = np.where(hi > lo, hi - lo, 1.0)
    at = lambda i, cells: F.least(F.lit(cells - 1), F.floor((F.col(spec.names[i]) - float(lo[i])) / float(span[i]) * cells)).cast("int")
    if layout == "grid":
        return index.withColumn("__c", at(0, 64) * 64 + at(1, 64)).repartitionByRange(n, "__c").sortWithinPartitions("__c", "f2").drop("__c")
    if layout == "zorder":
        axes = min(3, spec.size)
        z = F.lit(0).cast("bigint")
        for bit in range(10):
            for a in range(axes):
                z = z.bitwiseOR(F.shiftleft(F.shiftright(at(a, 1024), bit).bitwiseAND(F.lit(1)).cast("bigint"), bit * axes + a))
        return index.withColumn("__z", z).repartitionByRange(n, "__z").sortWithinPartitions("__z").drop("__z")
    raise ValueError(f"no layout {layout}")


def pack_nodes(index: DataFrame, spec: FeatureSpec, page: int = 4096) -> DataFrame:
    """A packed tree over a point or box index, as the simulated access path: ``level, node, lo*, hi*, entries``.
    Level 0 are leaves. A page holds ``page`` bytes of entries: 8 bytes a number, 16 for the id and offset."""
    point = "dw_off" in index.columns or "off" in index.columns
    first = [F.col(f"f{i}" if point else f"lo{i}") for i in range(spec.size)]
    last = [F.col(f"f{i}" if point else f"hi{i}") for i in range(spec.size)]
    key = "dw_off" if "dw_off" in index.columns else "off" if point else "start_off"
    leaf = max(2, page // (8 * spec.size * (1 if point else 2) + 16 + (0 if point else 8)))
    fan = max(2, page // (16 * spec.size + 8))
    n = index.count()
    tiles = max(1, round((n / leaf) ** 0.5))
    a, b = first[0], first[min(1, spec.size - 1)]
    # Tiles of the first axis by quantiles, so that no task sorts all of it; sorted, tiles - 1 numbers.
    cuts = index.agg(F.percentile_approx(a, [i / tiles for i in range(1, tiles)] or [0.5], 10_000)).first()[0] or []
    edges, axis = np.array(sorted(set(cuts))), "f0" if point else "lo0"

    def tiled(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for x in batches:
            yield pa.RecordBatch.from_arrays([*x.columns, pa.array(np.searchsorted(edges, x[axis].to_numpy()), pa.int64())], [*x.schema.names, "tile"])

    order = Window.partitionBy("tile").orderBy(b, a, "sid", key)
    rows = index.mapInArrow(tiled, ", ".join(f"`{n}` {t}" for n, t in [*index.dtypes, ("tile", "bigint")])).withColumn("r", F.row_number().over(order) - 1)
    placed = rows.withColumn("slot", F.floor(F.col("r") / leaf))
    boxes = placed.groupBy("tile", "slot").agg(*[F.min(c).alias(f"lo{i}") for i, c in enumerate(first)], *[F.max(c).alias(f"hi{i}") for i, c in enumerate(last)], F.count("*").alias("entries"))
    names = [f"{s}{i}" for s in ("lo", "hi") for i in range(spec.size)]
    # A tile's nodes follow those of the tiles before it: a row for each tile is summed, not one for each node.
    count = placed.groupBy("tile").agg((F.max("slot") + 1).alias("nodes"))
    ahead = Window.partitionBy(F.lit(0)).orderBy("tile").rowsBetween(Window.unboundedPreceding, -1)
    level = boxes.join(count.select("tile", F.coalesce(F.sum("nodes").over(ahead), F.lit(0)).alias("before")), "tile").withColumn("node", F.col("before") + F.col("slot"))
    level = materialise(level.select(F.lit(0).alias("level"), F.col("node").cast("bigint"), *names, "entries"), "leaves")  # each level above reads it
    out, depth, count = level, 0, level.count()
    while count > 1:
        depth += 1
        level = level.groupBy(F.floor(F.col("node") / fan).alias("node")).agg(*[F.min(f"lo{i}").alias(f"lo{i}") for i in range(spec.size)], *[F.max(f"hi{i}").alias(f"hi{i}") for i in range(spec.size)], F.count("*").alias("entries"))
        level = level.select(F.lit(depth).alias("level"), "node", *names, "entries")
        out, count = out.unionByName(level), -(-count // fan)
    return out
