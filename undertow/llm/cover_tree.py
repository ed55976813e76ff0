"""Exact threshold pairs of vectors by dual traversal of cover trees.

Unit vectors with cosine >= c lie within sqrt(2 - 2c). A tree's nodes cover their points by radii that halve from
level to level; a pair of nodes is dropped when their centres are further apart than the threshold and both radii
allow, and accepted whole when even their farthest points are within it. Only pairs that neither rule decides are
compared point by point.

The upper levels are grown over all tasks: a cell that is too large for one is split by centres that halve its
radius, level by level (``_grown``), and pairs of cells are opened from the roots down under the same two rules
(``_leaf_pairs``). Pairs of leaves that neither decides are the tasks, in which trees of their own are traversed.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from undertow.llm.shared import components, materialise, smallest_reachable

#: Vectors of a cell that a task compares with those of one more.
BLOCK = 8192
#: Vectors of a cell, about, among which its centres are looked for; they only place vectors.
SAMPLE = 1024
CENTRES = 64
#: Vectors that a task's tree does not divide further: so many are compared at once faster than they are told apart.
LEAF = 256
#: Vectors of a cell that one task moves to its children.
SHARE = 100_000
CELL = ("label", "dim", "cell")
_SLACK = 1e-9


@dataclass(eq=False)
class Node:
    centre: np.ndarray
    lo: int
    hi: int
    radius: float
    children: list[Node] = field(default_factory=list)


def farthest_first(x: np.ndarray, most: int, until: float = 0.0) -> tuple[list[int], np.ndarray, np.ndarray]:
    """Rows of ``x`` in farthest-first order from row 0, until all are within ``until`` or ``most`` are taken; for
    each row the place of its nearest in that order and the distance."""
    taken = [0]
    distance = np.sqrt(np.maximum(0.0, ((x - x[0]) ** 2).sum(1)))
    owner = np.zeros(len(x), np.int64)
    while len(taken) < most:
        i = int(distance.argmax())
        if distance[i] <= until:
            break
        to = np.sqrt(np.maximum(0.0, 2.0 - 2.0 * (x @ x[i])))
        to[i] = 0.0
        closer = to < distance
        owner[closer] = len(taken)
        distance[closer] = to[closer]
        taken.append(i)
    return taken, owner, distance


class CoverTree:
    """A tree over unit vectors; ``order`` lists rows so that each node's points are a range."""

    def __init__(self, x: np.ndarray, leaf: float):
        self.leaf, self.order = leaf, []
        self.root = self._grow(x, np.arange(len(x)), None)

    def _grow(self, x: np.ndarray, rows: np.ndarray, bound: float | None) -> Node:
        centre = x[rows[0]]
        distance = np.sqrt(((x[rows] - centre) ** 2).sum(1))
        node = Node(centre, len(self.order), 0, float(distance.max()))
        if node.radius <= self.leaf or len(rows) <= LEAF:
            self.order.extend(rows.tolist())
        else:
            half = (bound or node.radius) / 2
            taken, owner, _ = farthest_first(x[rows], min(CENTRES, -(-4 * len(rows) // LEAF)), half)
            by = np.argsort(owner, kind="stable")
            for group in np.split(rows[by], np.cumsum(np.bincount(owner, minlength=len(taken)))[:-1]):
                first = rows[taken[len(node.children)]]
                node.children.append(self._grow(x, np.concatenate([[first], group[group != first]]), half))
        node.hi = len(self.order)
        return node


def dual_pairs(x: np.ndarray, y: np.ndarray | None, cosine: float) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Links of cosine >= ``cosine`` in ``x`` (``y`` None) or between ``x`` and ``y``, rows being non-zero vectors:
    links of each row of x, of each row of y, and edges (row, row; y's rows follow x's) that connect what is linked."""
    near = float(np.sqrt(2 - 2 * cosine))
    unit = lambda a: a / np.sqrt((a * a).sum(1))[:, None]
    ux = unit(x)
    s = CoverTree(ux, near / 2)
    t, uy = (s, ux) if y is None else (CoverTree(uy := unit(y), near / 2), uy)
    so, to = np.array(s.order), np.array(t.order)
    px, py = x[so], (x if y is None else y)[to]
    nx, ny = np.sqrt((px * px).sum(1)), np.sqrt((py * py).sum(1))
    cx, cy = np.zeros(len(px) + 1, np.int64), np.zeros(len(py) + 1, np.int64)
    shift = 0 if y is None else len(x)
    edges_a, edges_b = [], []

    def accept(a: Node, b: Node) -> None:
        cx[a.lo : a.hi] += b.hi - b.lo
        cy[b.lo : b.hi] += a.hi - a.lo
        edges_a.extend([np.full(b.hi - b.lo, so[a.lo]), so[a.lo : a.hi]])
        edges_b.extend([to[b.lo : b.hi] + shift, np.full(a.hi - a.lo, to[b.lo] + shift)])

    def compare(a: Node, b: Node) -> None:
        for lo in range(a.lo, a.hi, 1024):
            hi = min(a.hi, lo + 1024)
            hit = (px[lo:hi] @ py[b.lo : b.hi].T) / (nx[lo:hi, None] * ny[None, b.lo : b.hi]) >= cosine
            if y is None and a is b:
                hit[np.arange(hi - lo), np.arange(lo - a.lo, hi - a.lo)] = False
            i, j = np.nonzero(hit)
            if len(i):
                cx[lo:hi] += hit.sum(1)
                if y is not None or a is not b:
                    cy[b.lo : b.hi] += hit.sum(0)
                u, v = so[lo + i], to[b.lo + j] + shift
                node, root = smallest_reachable(u, v)
                edges_a.append(node)
                edges_b.append(root)

    stack: list[tuple[Node, Node]] = [(s.root, t.root)]
    while stack:
        a, b = stack.pop()
        own = y is None and a is b
        if own and 2 * a.radius <= near - _SLACK:
            n = a.hi - a.lo
            cx[a.lo : a.hi] += n - 1
            edges_a.append(np.full(n, so[a.lo]))
            edges_b.append(so[a.lo : a.hi])
            continue
        if not a.children and not b.children:
            compare(a, b)
            continue
        # The wider node is opened; of one node with itself, each pair of children once.
        left = a.children if a.children and (own or not b.children or a.radius >= b.radius or a.radius > near) else [a]
        right = b.children if b.children and (own or left == [a] or b.radius > near) else [b]
        for i in range(0, len(left), 512):
            part = left[i : i + 512]
            apart = np.sqrt(np.maximum(0.0, 2.0 - 2.0 * (np.stack([c.centre for c in part]) @ np.stack([c.centre for c in right]).T)))
            radii = np.array([c.radius for c in part])[:, None] + np.array([c.radius for c in right])[None, :]
            # Near zero the root of a rounded difference is off by about 1e-8.
            maybe = apart - radii <= near + 1e-7
            if own:
                maybe &= np.arange(i, i + len(part))[:, None] <= np.arange(len(right))[None, :]
            for p, q in zip(*np.nonzero(maybe), strict=True):
                c, d = part[p], right[q]
                if not (own and c is d) and apart[p, q] + radii[p, q] <= near - 1e-7:
                    accept(c, d)
                else:
                    stack.append((c, d))
    links_x, links_y = np.zeros(len(px), np.int64), np.zeros(len(py), np.int64)
    if y is None:
        links_x[so] = cx[:-1] + cy[:-1]
    else:
        links_x[so], links_y[to] = cx[:-1], cy[:-1]
    a = np.concatenate(edges_a) if edges_a else np.zeros(0, np.int64)
    b = np.concatenate(edges_b) if edges_b else np.zeros(0, np.int64)
    return links_x, links_y, a, b


def _usable(batch: pa.RecordBatch) -> Iterator[tuple[int, np.ndarray]]:
    for i, v in enumerate(batch["embedding"].to_pylist()):
        if v is not None and len(v) and None not in v:
            a = np.array(v, np.float64)
            if np.isfinite(a).all() and 0 < (a * a).sum() < np.inf:
                yield i, a


def _units(raw: list[bytes]) -> np.ndarray:
    x = np.frombuffer(b"".join(raw), np.float64).reshape(len(raw), -1)
    return x / np.sqrt((x * x).sum(1))[:, None]


def _grown(flat: DataFrame, near: float, block: int) -> tuple[DataFrame, list[DataFrame]]:
    """The upper levels of a cover tree for each label and dimension, over all tasks.

    A cell of more than ``block`` vectors is split by centres in farthest-first order over a sample of it, until the
    sample lies within half its radius or as many are taken as give cells of a quarter of ``block``, ``CENTRES`` at most;
    its vectors go to the nearest. Cells that links
    hold together (twice the radius within ``near``) and those that a split leaves whole and as wide are not split
    again.
    Returns the vectors with their leaf's ``cell``, and for each level the table of steps: ``parent, cell,
    centre, radius``, a leaf being its own child.
    """
    spark = flat.sparkSession
    n_parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    names = ["vec_id", *CELL, "v", "away"]

    def split(table: pa.Table) -> pa.Table:
        until = table["radius"][0].as_py() / 2
        x = _units(table["v"].to_pylist())
        taken, _, _ = farthest_first(x, min(CENTRES, -(-4 * table["n"][0].as_py() // block)), until)
        k = len(taken)
        same = {c: pa.array([table[c][0].as_py()] * k, table.schema.field(c).type) for c in CELL}
        return pa.table(same | {"child": pa.array(range(k), pa.int32()), "centre": pa.array(list(x[taken]), pa.list_(pa.float64()))})

    def assign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Rows of a cell come behind the one that has its centres."""
        key, centres = None, np.zeros((0, 0))
        for batch in batches:
            keys = list(zip(*(batch[c].to_pylist() for c in CELL), strict=True))
            heads = [i for i, x in enumerate(batch["centres"].is_valid().to_pylist()) if x]
            edges = sorted({0, *heads, batch.num_rows})
            for i, j in zip(edges[:-1], edges[1:], strict=True):
                if heads and i in heads:
                    key, centres = keys[i], np.array(batch["centres"][i].as_py())
                    i += 1
                for s in range(i, j, 2048):
                    rows = batch.slice(s, min(2048, j - s))
                    if any(k != key for k in keys[s : s + rows.num_rows]):
                        raise ValueError("vectors of a cell came without its centres")
                    d = np.sqrt(np.maximum(0.0, 2.0 - 2.0 * (_units(rows["v"].to_pylist()) @ centres.T)))
                    child = d.argmin(1)
                    cell = pa.array([f"{key[2]}.{c}" for c in child.tolist()], pa.string())
                    yield pa.RecordBatch.from_arrays([rows["vec_id"], rows["label"], rows["dim"], cell, rows["v"], pa.array(d.min(1))], names)

    schema = "vec_id bigint, label string, dim int, cell string, v binary, away double"
    active, done, steps = flat.select("vec_id", "label", "dim", F.lit("0").alias("cell"), "v", F.lit(2.0).alias("away")), None, []
    nodes = materialise(active.groupBy(*CELL).agg(F.count("*").alias("n"), F.lit(2.0).alias("radius")).withColumn("leaf", F.col("n") <= block), "nodes")
    leaves = nodes.where("leaf").select("label", "dim", F.col("cell").alias("parent"), "cell", F.lit(None).cast("array<double>").alias("centre"), "radius")
    while True:
        ended = active.join(nodes.where("leaf").select(*CELL), list(CELL), "left_semi").select("vec_id", "v", *CELL)
        done = ended if done is None else done.union(ended)
        large = nodes.where("not leaf")
        if large.isEmpty():
            return done, steps
        rows = active.join(large.select(*CELL, "n", "radius"), list(CELL))
        sample = rows.where(F.pmod(F.xxhash64("vec_id", "v"), F.ceil(F.col("n") / SAMPLE)) == 0).select(*CELL, "n", "radius", "v")
        centres = materialise(sample.groupBy(*CELL).applyInArrow(split, "label string, dim int, cell string, child int, centre array<double>"), "centres")
        # Each cell's centres travel as one row to every share of its vectors.
        shares = F.ceil(F.col("n") / SHARE)
        packed = centres.groupBy(*CELL).agg(F.transform(F.array_sort(F.collect_list(F.struct("child", "centre"))), lambda x: x["centre"]).alias("centres"))  # CENTRES rows a cell
        packed = packed.join(large.select(*CELL, "n"), list(CELL)).withColumn("share", F.explode(F.sequence(F.lit(0).cast("bigint"), shares - 1)))
        dealt = rows.select("vec_id", *CELL, "v", F.pmod(F.xxhash64("v", "vec_id"), shares).alias("share"), F.lit(None).cast("array<array<double>>").alias("centres"))
        dealt = dealt.unionByName(packed.select(F.lit(None).cast("bigint").alias("vec_id"), *CELL, F.lit(None).cast("binary").alias("v"), "share", "centres"))
        sorted_rows = dealt.repartition(n_parts, *CELL, "share").sortWithinPartitions(*CELL, "share", F.col("centres").isNull())
        moved = materialise(sorted_rows.select("vec_id", *CELL, "v", "centres").mapInArrow(assign, schema), "moved")
        parent = F.substring_index("cell", ".", len(steps) + 1)
        made = moved.groupBy(*CELL).agg(F.count("*").alias("n"), F.max("away").alias("radius")).withColumn("parent", parent)
        made = made.join(large.select("label", "dim", F.col("cell").alias("parent"), F.col("n").alias("before"), F.col("radius").alias("wider")), ["label", "dim", "parent"])
        joined = made.join(centres.select("label", "dim", F.col("cell").alias("parent"), F.concat_ws(".", "cell", "child").alias("cell"), "centre"), ["label", "dim", "parent", "cell"])
        leaf = (F.col("n") <= block) | (2 * F.col("radius") <= near - 1e-6) | ((F.col("n") == F.col("before")) & (F.col("radius") > 0.75 * F.col("wider")))
        nodes = materialise(joined.select("label", "dim", "parent", "cell", "centre", "radius", "n", leaf.alias("leaf")), "nodes")
        step = nodes.select("label", "dim", "parent", "cell", "centre", "radius")
        step = step.unionByName(leaves)
        steps.append(step)
        own = step.join(nodes.where("not leaf").select(*CELL), list(CELL), "left_anti")
        leaves = materialise(own.withColumn("parent", F.col("cell")), "leaves")
        active = moved


def _leaf_pairs(placed: DataFrame, steps: list[DataFrame], near: float) -> DataFrame:
    """``label, dim, a, b, sure``: pairs of leaves (and each leaf with itself) that their covering radii do not exclude,
    found level by level from the roots down; ``sure`` where even their farthest points are within ``near``."""
    pairs = placed.select("label", "dim").distinct().select("label", "dim", F.lit("0").alias("a"), F.lit("0").alias("b"), F.lit(False).alias("sure"))
    for step in steps:
        sides = [step.select("label", "dim", F.col("parent").alias(s), F.col("cell").alias(f"{s}2"), F.col("centre").alias(f"c{s}"), F.col("radius").alias(f"r{s}")) for s in ("a", "b")]
        opened = pairs.drop("sure").join(sides[0], ["label", "dim", "a"]).join(sides[1], ["label", "dim", "b"]).where("a <> b or a2 <= b2")
        squares = F.aggregate(F.zip_with("ca", "cb", lambda x, y: (x - y) * (x - y)), F.lit(0.0), lambda s, x: s + x)
        reach = F.col("ra") + F.col("rb")
        apart = F.when(F.col("a2") == F.col("b2"), F.lit(0.0)).otherwise(F.sqrt(squares))
        kept = opened.where(apart - reach <= near + 1e-6).select("label", "dim", F.col("a2").alias("a"), F.col("b2").alias("b"), (apart + reach <= near - 1e-6).alias("sure"))
        pairs = materialise(kept, "node-pairs")
    return pairs


def linked(vectors: DataFrame, cosine: float = 0.93, block: int = BLOCK) -> DataFrame:
    """``vectors (vec_id, embedding, label, ...)`` -> ``vec_id, n_links, component_id, kept``, one row for each row.

    Vectors link if their labels are equal and not null, their dimensions agree and their cosine in double
    precision is ``cosine`` or more. A vector that is null, empty, zero, or holds nulls or non-finite components
    links with nothing. Rows with one vec_id are one vector if their embeddings agree (it counts once), and share
    their links if not; a null vec_id links with nothing and has no component.
    """
    spark = vectors.sparkSession
    table = vectors.select(F.col("vec_id").cast("bigint").alias("vec_id"), F.col("label").cast("string").alias("label"), "embedding")
    usable = table.where("vec_id is not null and label is not null and embedding is not null").dropDuplicates(["vec_id", "label", "embedding"])

    def plain(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            got = list(_usable(batch))
            at = pa.array([i for i, _ in got], pa.int64())
            yield pa.RecordBatch.from_arrays([batch["vec_id"].take(at), batch["label"].take(at), pa.array([len(a) for _, a in got], pa.int32()), pa.array([a.tobytes() for _, a in got], pa.binary())], ["vec_id", "label", "dim", "v"])

    flat = materialise(usable.mapInArrow(plain, "vec_id bigint, label string, dim int, v binary"), "vectors")
    near = float(np.sqrt(2 - 2 * cosine))
    grown, steps = _grown(flat, near, block)
    placed = materialise(grown, "placed")
    pairs = materialise(_leaf_pairs(placed, steps, near), "pairs")
    cells = materialise(placed.groupBy(*CELL).agg(F.count("*").alias("n"), F.min("vec_id").alias("least")), "cells")

    # Pairs of leaves whose farthest points are near enough, a leaf with itself among them, are links as they stand.
    accepted = pairs.where("sure").select(*CELL[:2], "a", "b")
    both = accepted.select(*CELL[:2], F.col("a").alias("cell"), F.col("b").alias("other")).union(accepted.where("a <> b").select(*CELL[:2], "b", "a"))
    of = cells.select(*CELL[:2], F.col("cell").alias("other"), F.col("n").alias("others"), F.col("least").alias("other_least"))
    told = materialise(both.join(of, [*CELL[:2], "other"]).withColumn("own", (F.col("cell") == F.col("other")).cast("bigint")), "accepted")
    sums = told.groupBy(*CELL).agg((F.sum("others") - F.sum("own")).alias("n"), F.min("other_least").alias("other"))
    sure = placed.join(sums, list(CELL)).where("n > 0").select(F.col("vec_id").alias("node"), "other", "n")
    between = told.where("own = 0").join(cells.select(*CELL, "least"), list(CELL)).select("least", "other_least")

    parts = cells.select(*CELL, F.ceil(F.col("n") / block).cast("int").alias("parts"))
    chunked = materialise(placed.join(parts, list(CELL)).withColumn("part", F.pmod(F.xxhash64("vec_id", "v"), F.col("parts")).cast("int")), "chunked")
    open_ = pairs.where("not sure").select(*CELL[:2], "a", "b")
    for side in ("a", "b"):
        numbers = F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias(f"part_{side}")
        open_ = open_.join(parts.withColumnRenamed("cell", side), [*CELL[:2], side]).select(*[c for c in open_.columns], numbers)
    open_ = open_.where("a <> b or part_a <= part_b").withColumn("pair", F.xxhash64(*CELL[:2], "a", "b", "part_a", "part_b"))
    open_ = materialise(open_, "open")
    ends = open_.select(*CELL[:2], F.col("a").alias("cell"), F.col("part_a").alias("part"), "pair", F.lit(0).alias("side"))
    ends = ends.union(open_.where("a <> b or part_a <> part_b").select(*CELL[:2], "b", "part_b", "pair", F.lit(1)))
    dealt = chunked.select("vec_id", "v", *CELL, "part").join(ends, [*CELL, "part"]).select("pair", "side", "vec_id", "v")

    def traverse(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pair, ids, raw = None, ([], []), ([], [])

        def solve() -> pa.RecordBatch:
            x, y = (np.frombuffer(b"".join(r), np.float64).reshape(len(r), -1) if r else None for r in raw)
            cx, cy, p, q = dual_pairs(x, y, cosine)
            names = np.array([*ids[0], *ids[1]], np.int64)
            count = np.concatenate([cx, cy]) if y is not None else cx
            u, v = smallest_reachable(names[p], names[q]) if len(p) else (p, q)
            hit = count > 0
            node = np.concatenate([names[hit], u[u != v]])
            other = np.concatenate([np.zeros(hit.sum(), np.int64), v[u != v]])
            n = np.concatenate([count[hit], np.zeros((u != v).sum(), np.int64)])
            return pa.RecordBatch.from_arrays([pa.array(node), pa.array(other), pa.array(n)], ["node", "other", "n"])

        for batch in batches:
            for k, side, i, v in zip(*(batch[c].to_pylist() for c in ("pair", "side", "vec_id", "v")), strict=True):
                if k != pair:
                    if ids[0]:
                        yield solve()
                    pair, ids, raw = k, ([], []), ([], [])
                ids[side].append(i)
                raw[side].append(v)
        if ids[0]:
            yield solve()

    n = int(spark.conf.get("spark.sql.shuffle.partitions"))
    found = dealt.repartition(n, "pair").sortWithinPartitions("pair", "side").mapInArrow(traverse, "node bigint, other bigint, n bigint")
    found = materialise(found, "links")
    links = found.where("n > 0").select("node", "n").union(sure.select("node", "n")).groupBy(F.col("node").alias("a")).agg(F.sum("n").alias("n_links"))
    edges = found.where("n = 0").select("node", "other").union(sure.select("node", "other")).union(between)
    roots = components(edges.toDF("a", "b"))
    rows = table.select("vec_id").join(links, F.col("vec_id") == F.col("a"), "left").join(roots, F.col("vec_id") == F.col("node"), "left")
    component = F.coalesce("root", "vec_id")
    return rows.select("vec_id", F.coalesce("n_links", F.lit(0)).alias("n_links"), component.alias("component_id"), (F.col("vec_id") == component).alias("kept"))
