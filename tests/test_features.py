from __future__ import annotations

import numpy as np
import pytest

from undertow.functions.bounds import slack
from undertow.functions.features import FeatureSpec, window_features
from undertow.operators.boxes import fixed_ends, greedy_ends, greedy_ends_of, query_runs


@pytest.mark.parametrize("kind", ["haar", "dft", "dft_sym", "identity"])
@pytest.mark.parametrize("w", [16, 24, 64])
def test_feature_distance_is_a_lower_bound(kind, w):
    rng = np.random.default_rng(3)
    x = rng.integers(-1000, 1000, (200, w))
    for f in (1, 3, 6):
        spec = FeatureSpec(kind, w, f)
        p = np.concatenate([window_features(r, np.array([0]), spec) for r in x])
        d2 = (np.array(spec.weights()) * (p[:-1] - p[1:]) ** 2).sum(1) / spec.scale
        true = ((x[:-1] - x[1:]) ** 2).sum(1)
        assert (d2 <= true * (1 + 1e-9) + 1e-6).all()
        if kind == "identity":
            assert np.allclose(d2, true)


def test_more_features_are_tighter():
    rng = np.random.default_rng(4)
    x = np.cumsum(rng.integers(-5, 6, (50, 64)), axis=1)
    last = np.zeros(49)
    for f in (1, 2, 4, 6):
        spec = FeatureSpec("haar", 64, f)
        p = np.concatenate([window_features(r, np.array([0]), spec) for r in x])
        d2 = (np.array(spec.weights()) * (p[:-1] - p[1:]) ** 2).sum(1) / spec.scale
        assert (d2 >= last - 1e-9).all()
        last = d2


@pytest.mark.parametrize("w", [16, 20, 256])
def test_haar_from_prefix_sums_is_the_basis_product(w):
    v = np.random.default_rng(1).integers(-10**6, 10**6, 600)
    spec = FeatureSpec("haar", w)
    got = window_features(v, np.arange(600 - w + 1), spec)
    views = np.lib.stride_tricks.sliding_window_view(v, w)
    assert (got == views @ spec.basis().T).all()


def test_fourier_layout():
    v = np.random.default_rng(2).normal(size=64)
    c = np.fft.fft(v) / 8
    expect = [c[0].real, c[1].real, c[1].imag, c[2].real, c[2].imag, c[3].real]
    assert np.allclose(window_features(v, np.array([0]), FeatureSpec("dft", 64))[0], expect)


def test_slack_covers_large_values():
    """Equal windows of magnitude 1e9 that are multiplied singly and in a batch."""
    rng = np.random.default_rng(5)
    v = 1e9 + rng.normal(size=5000)
    spec = FeatureSpec("dft", 256)
    batch = window_features(v, np.arange(4000), spec)
    single = np.concatenate([window_features(v[i : i + 256], np.array([0]), spec) for i in range(0, 4000, 97)])
    gap = np.sqrt(((batch[::97][: len(single)] - single) ** 2).sum(1)).max()
    assert gap <= slack(6, 256, float(np.sqrt((v[:256] ** 2).sum()) * 1.01), 0.0)


def test_runs():
    assert fixed_ends(10, 4).tolist() == [4, 8, 10]
    assert query_runs(257, 1).tolist() == [257] and len(query_runs(257, 8)) == 8
    pts = np.array([[0.0, 0], [0.01, 0], [0.02, 0], [0.9, 0.9], [0.91, 0.9]])
    assert greedy_ends(pts, 0.05, np.zeros(2), np.ones(2)).tolist() == [3, 5]
    assert greedy_ends(pts, 50.0, np.zeros(2), np.ones(2)).tolist() == [5]


def test_runs_grown_side_by_side_are_the_same():
    rng = np.random.default_rng(6)
    trails = [np.cumsum(rng.normal(size=(n, 6)), axis=0) for n in (1, 2, 700, 333, 64, 700, 5, 90, 12)]
    lo, hi = np.min([t.min(0) for t in trails], axis=0), np.max([t.max(0) for t in trails], axis=0)
    tried = [1e-3, 0.02, 0.25, 4.0]
    for some in (trails, trails[:1]):
        for t, ends in zip(some, greedy_ends_of(some, tried, lo, hi), strict=True):
            for e, x in zip(tried, ends, strict=True):
                assert x.tolist() == greedy_ends(t, e, lo, hi).tolist()
