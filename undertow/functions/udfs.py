"""The methods' functions as Arrow, pandas and table functions."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, DoubleType, LongType, StructType

from undertow.functions.bounds import pieces_ddm
from undertow.functions.features import FeatureSpec, window_features


@F.arrow_udf(DoubleType())
def l2_udf(a: pa.Array, b: pa.Array) -> pa.Array:
    """Euclidean distance of array pairs; null where either is null or the lengths differ."""
    pairs = zip(a.to_pylist(), b.to_pylist(), strict=True)
    return pa.array([None if x is None or y is None or len(x) != len(y) else float(np.sqrt(((np.array(x, float) - np.array(y, float)) ** 2).sum())) for x, y in pairs], pa.float64())


def _mapped(kind: str, f: int):
    @F.pandas_udf(ArrayType(DoubleType()))
    def apply(values: pd.Series) -> pd.Series:
        def one(v):
            if v is None or len(v) < f:
                return None
            spec = FeatureSpec(kind, len(v), f)
            out = spec.basis() @ np.asarray(v, float)
            return out / np.sqrt(spec.scale / np.array(spec.weights())) if spec.exact else out

        return values.map(one)

    return apply


def haar_udf(f: int):
    """Orthonormal Haar features of an array; null for arrays shorter than ``f``."""
    return _mapped("haar", f)


def dft_udf(f: int):
    return _mapped("dft", f)


@F.udtf(returnType=StructType().add("start", LongType()).add("part", ArrayType(LongType())))
class SlidingWindows:
    """``sliding_windows(values, w)``: every window of ``w`` entries with its start, from 1."""

    def eval(self, values: list, w: int) -> Iterator[tuple]:
        for i in range(len(values or []) - w + 1):
            yield i + 1, values[i : i + w]


@F.udtf(returnType=StructType().add("off", LongType()).add("d2", LongType()))
class DisjointMatches:
    """``ddm_matches(start_pos, own, values, query, w, eps2)``, whole numbers: the slices that begin in a chunk's own entries and lie
    within the squared tolerance, by Haar points of the chunk's disjoint windows and exact distances. The chunk needs
    a halo of the query's length less one."""

    def eval(self, start_pos: int, own: int, values: list, query: list, w: int, eps2: float) -> Iterator[tuple]:
        x, q, spec = np.array(values, np.int64), np.array(query, np.int64), FeatureSpec("haar", w)
        p = pieces_ddm(len(q), w)
        if len(x) < len(q):
            return
        at = np.arange(0, len(x) - w + 1, w)
        points, probes = window_features(x, at, spec), window_features(q, np.arange(len(q) - w + 1), spec)
        weights = np.array(spec.weights())
        near = (weights * (points[:, None, :] - probes[None, :, :]) ** 2).sum(2) * p <= eps2 * spec.scale
        window, shift = np.nonzero(near)
        offs = np.unique(at[window] - shift)
        for o in offs[(offs >= 0) & (offs < min(own, len(x) - len(q) + 1))].tolist():
            d2 = int(((x[o : o + len(q)] - q) ** 2).sum())
            if d2 <= eps2:
                yield start_pos + o, d2


@F.pandas_udf(DoubleType())
def window_energy(v: pd.Series) -> float:
    """Sum of squares of a group's values, as an aggregate."""
    return float((v.astype(float) ** 2).sum())
