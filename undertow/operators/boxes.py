"""Ways to cut a trail of points into runs, one box for each; and the tuning that gives runs a wanted size."""

from __future__ import annotations

import numpy as np
from pyspark.sql import functions as F

from undertow.functions.features import FeatureSpec
from undertow.operators.index import over_groups, sliding_features, sliding_ranges
from undertow.sources.chunks import Sequences, chunks

#: Runs that are worth growing side by side.
FEWEST_LANES = 8


def fixed_ends(n: int, m: int) -> np.ndarray:
    """Ends of runs of ``m`` points."""
    return np.minimum(np.arange(m, n + m, m), n)


def greedy_ends(points: np.ndarray, eps_hat: float, lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
    """Ends of runs that grow while the estimated accesses for each point, the volume of the box enlarged by
    ``eps_hat`` on all sides over its points, do not rise. Axes are scaled to [0, 1) by ``lo`` and ``hi``."""
    scaled = ((points - lo) / np.where(hi > lo, hi - lo, 1.0)).tolist()
    ends, low, high, cost, size, grow = [], None, None, 0.0, 0, 2 * eps_hat
    for i, p in enumerate(scaled):
        if size:
            new_low, new_high = list(map(min, low, p)), list(map(max, high, p))
            volume = 1.0
            for a, b in zip(new_low, new_high, strict=True):
                volume *= b - a + grow
            new_cost = volume / (size + 1)
            if new_cost <= cost:
                low, high, cost, size = new_low, new_high, new_cost, size + 1
                continue
            ends.append(i)
        low, high, cost, size = p, p, grow ** len(p), 1
    return np.array([*ends, len(scaled)])


def greedy_ends_of(trails: list[np.ndarray], tried: list[float], lo: np.ndarray, hi: np.ndarray) -> list[list[np.ndarray]]:
    """``greedy_ends`` of each trail for each tolerance, with the same arithmetic: all of them take a step together."""
    if len(trails) * len(tried) < FEWEST_LANES:
        return [[greedy_ends(t, e, lo, hi) for e in tried] for t in trails]
    sizes = np.array([len(t) for t in trails])
    steps = np.zeros((sizes.max(), len(lo), 1, len(trails)))
    for k, t in enumerate(trails):
        steps[: len(t), :, 0, k] = (t - lo) / np.where(hi > lo, hi - lo, 1.0)
    grow = np.array([2 * e for e in tried])[:, None]
    alone = np.array([(2 * e) ** len(lo) for e in tried])[:, None]
    shape = (len(lo), len(tried), len(trails))
    low, high = np.broadcast_to(steps[0], shape).copy(), np.broadcast_to(steps[0], shape).copy()
    cost, size = np.broadcast_to(alone, shape[1:]).copy(), np.ones(shape[1:])
    cuts = np.zeros((len(steps), *shape[1:]), bool)
    for i, p in enumerate(steps[1:], 1):
        np.minimum(low, p, out=low)
        np.maximum(high, p, out=high)
        side = high - low
        side += grow
        volume = side[0]
        for s in side[1:]:
            volume *= s
        size += 1
        volume /= size
        cut = np.greater(volume, cost, out=cuts[i])
        cost = volume
        if cut.any():
            np.copyto(low, p, where=cut)
            np.copyto(high, p, where=cut)
            np.copyto(cost, alone, where=cut)
            size[cut] = 1
    return [[np.append(np.nonzero(cuts[:n, j, k])[0], n) for j in range(len(tried))] for k, n in enumerate(sizes)]


def query_runs(n: int, count: int) -> np.ndarray:
    """Ends of ``count`` runs of about equal size."""
    return fixed_ends(n, -(-n // count))


def tune_eps_hat(seqs: Sequences, spec: FeatureSpec, target: float, low: float = 1e-3, high: float = 64.0, rounds: int = 3, width: int = 7) -> float:
    """The estimated tolerance at which greedy runs hold ``target`` points on average over all chunks. Each round tries
    ``width`` tolerances in one pass over the data and brings home one sum for each."""
    lo, hi = sliding_ranges(seqs, spec)
    for _ in range(rounds):
        tried = np.geomspace(low, high, width + 2)[1:-1].tolist()

        def runs(group: list[tuple[str, int, int, np.ndarray]], tried: list[float] = tried) -> list[dict[str, np.ndarray]]:
            trails = [t for t in (sliding_features(own, values, spec) for _, _, own, values in group) if len(t)]
            ends = greedy_ends_of(trails, tried, lo, hi) if trails else []
            counts = [sum(len(e[j]) for e in ends) for j in range(len(tried))]
            return [{"e": np.arange(len(tried)), "runs": np.array(counts), "points": np.full(len(tried), sum(map(len, trails)))}]

        counted = over_groups(chunks(seqs, spec.w - 1), "e bigint, runs bigint, points bigint", runs)
        mean = {r["e"]: r["points"] / max(1, r["runs"]) for r in counted.groupBy("e").agg(F.sum("runs").alias("runs"), F.sum("points").alias("points")).collect()}
        small = [e for i, e in enumerate(tried) if mean.get(i, 0.0) < target]
        low, high = max([low, *small]), min([high, *[e for e in tried if e not in small]])
    return (low * high) ** 0.5
