"""Feature maps from windows to a few dimensions, all with distances at most the true ones.

Haar features are kept as whole numbers (sums of entries with signs) and a weight for each: the squared feature
distance times w is the sum of weight * difference^2, so tests on whole-number sequences are exact. Fourier and
identity features are doubles of weight 1 with a slack for rounding.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F


@dataclass(frozen=True)
class FeatureSpec:
    kind: str  # haar, dft, dft_sym or identity
    w: int
    f: int = 6

    def __post_init__(self) -> None:
        if self.kind not in ("haar", "dft", "dft_sym", "identity"):
            raise ValueError(f"no feature map {self.kind}")
        if self.f > self.w:
            raise ValueError("more features than entries in a window")

    @property
    def exact(self) -> bool:
        return self.kind == "haar"

    @property
    def size(self) -> int:
        return self.w if self.kind == "identity" else self.f

    @property
    def names(self) -> list[str]:
        return [f"f{i}" for i in range(self.size)]

    @property
    def type(self) -> str:
        return "bigint" if self.exact else "double"

    def basis(self) -> np.ndarray:
        """Rows whose products with a window are its features."""
        return {"haar": haar_basis, "dft": dft_basis, "dft_sym": lambda w, f: dft_basis(w, f, True), "identity": lambda w, f: np.eye(w)}[self.kind](self.w, self.f)

    def weights(self) -> list[int]:
        """Weights of squared differences; their sum is w times the squared distance for Haar, else that itself."""
        return [padded(self.w) // s for s in haar_supports(self.w, self.f)] if self.exact else [1] * self.size

    @property
    def scale(self) -> int:
        return padded(self.w) if self.exact else 1


def padded(w: int) -> int:
    """The next power of two: a shorter window counts as followed by zeros, which changes no distance."""
    return 1 << (w - 1).bit_length()


def haar_supports(w: int, f: int) -> list[int]:
    size, out = padded(w), [padded(w)]
    while len(out) < f:
        out += [size] * (padded(w) // size)
        size //= 2
    return out[:f]


def haar_basis(w: int, f: int) -> np.ndarray:
    """Signs of the first ``f`` Haar functions, the mean first and then differences from coarse to fine."""
    size = padded(w)
    rows, width = [np.ones(size, np.int64)], size
    while len(rows) < f:
        for start in range(0, size, width):
            row = np.zeros(size, np.int64)
            row[start : start + width // 2], row[start + width // 2 : start + width] = 1, -1
            rows.append(row)
        width //= 2
    return np.array(rows[:f])[:, :w]


def dft_basis(w: int, f: int, symmetric: bool = False) -> np.ndarray:
    """Real and imaginary parts of the leading Fourier coefficients, scaled by 1/sqrt(w). The imaginary part of the
    first, always 0, is left out, so six features end with the real part of the fourth. ``symmetric`` weighs the
    others by sqrt(2), as each stands for its conjugate too."""
    k, t, rows = 0, np.arange(w), []
    while len(rows) < f:
        weight = math.sqrt(2) if symmetric and 0 < k < w / 2 else 1.0
        rows.append(weight * np.cos(2 * np.pi * k * t / w))
        if 0 < k < w / 2:
            rows.append(-weight * np.sin(2 * np.pi * k * t / w))
        k += 1
    return np.array(rows[:f]) / math.sqrt(w)


def _haar_from(prefix: np.ndarray, starts: np.ndarray, w: int, f: int) -> np.ndarray:
    """Haar features of the windows at ``starts`` from prefix sums: a few lookups each, whatever w is."""
    out, size, width = [], padded(w), padded(w)
    part = lambda a, b: prefix[np.minimum(starts + min(b, w), len(prefix) - 1)] - prefix[starts + min(a, w)]
    out.append(part(0, size))
    while len(out) < f:
        for s in range(0, size, width):
            out.append(part(s, s + width // 2) - part(s + width // 2, s + width))
        width //= 2
    return np.stack(out[:f], axis=1)


def window_features(values: np.ndarray, starts: np.ndarray, spec: FeatureSpec) -> np.ndarray:
    """Features of the windows of ``values`` that begin at ``starts`` (from 0), one row each."""
    if not len(starts):
        return np.zeros((0, spec.size), np.int64 if spec.exact else np.float64)
    if spec.exact:
        return _haar_from(np.concatenate([[0], np.cumsum(values.astype(np.int64))]), starts, spec.w, spec.f)
    views = np.lib.stride_tricks.sliding_window_view(values.astype(np.float64), spec.w)
    basis = spec.basis().T
    return np.concatenate([views[starts[i : i + 4096]] @ basis for i in range(0, len(starts), 4096)])


def feature_d2(spec: FeatureSpec, left: list[Column], right: list[Column]) -> Column:
    """``spec.scale`` times the squared feature distance."""
    terms = [w * (a - b) * (a - b) for w, a, b in zip(spec.weights(), left, right, strict=True)]
    return sum(terms[1:], terms[0])


def box_d2(spec: FeatureSpec, point: list[Column], lo: list[Column], hi: list[Column]) -> Column:
    """``spec.scale`` times the squared distance from a point to a box."""
    zero = F.lit(0).cast(spec.type)
    gaps = [F.greatest(a - x, x - b, zero) for x, a, b in zip(point, lo, hi, strict=True)]
    terms = [w * g * g for w, g in zip(spec.weights(), gaps, strict=True)]
    return sum(terms[1:], terms[0])
