from __future__ import annotations

import pytest

from undertow.functions import bounds
from undertow.plans.planner import plan_match


def whole_windows(off: int, length: int, w: int) -> int:
    return sum(1 for k in range((off + length) // w + 2) if k * w + 1 >= off and k * w + w <= off + length - 1)


def test_min_included_is_the_minimum_over_positions():
    for w in range(1, 20):
        for length in range(2 * w - 1, 90):
            assert bounds.min_included(length, w) == min(whole_windows(off, length, w) for off in range(1, w + 1))


def test_two_slices_of_one_length_hold_one_and_two_windows():
    assert [whole_windows(off, 15, 8) for off in (1, 2)] == [1, 1]
    assert [whole_windows(off, 16, 8) for off in (1, 2)] == [2, 1]


def test_window_limits():
    assert bounds.max_window_ddm(512) == 256 and bounds.max_window_sdm(512) == 512
    assert bounds.pieces_ddm(31, 16) == 1
    with pytest.raises(ValueError, match="too large"):
        bounds.pieces_ddm(30, 16)
    with pytest.raises(ValueError, match="too large"):
        bounds.pieces_sdm(15, 16)
    assert [bounds.min_included(n, 256) for n in (512, 768, 1024)] == [1, 2, 3]
    assert [bounds.pieces_sdm(n, 512) for n in (512, 768, 1024)] == [1, 1, 2]


def test_planner():
    plan = plan_match(512, 768, 10.0)
    assert (plan.w, plan.p, plan.method) == (256, 2, "ddm_box")
    assert plan_match(512, 768, 10.0, hit_share=0.9).method == "scan"
    assert plan_match(500, 600, 1.0, kind="haar").w == 128
    with pytest.raises(ValueError):
        plan_match(512, 768, 10.0, w=300)


def test_included_and_decomposed_columns(spark):
    rows = spark.range(1, 60).selectExpr("id as off")
    for w, length in ((8, 15), (8, 16), (5, 31)):
        d = bounds.decompose(rows["off"], length, w)
        for r in rows.select("off", bounds.included_windows(rows["off"], length, w).alias("n"), d.alias("d")).collect():
            assert r["n"] == whole_windows(r["off"], length, w)
            assert r["d"]["head"] + r["d"]["windows"] * w + r["d"]["tail"] == length
            assert (r["off"] + r["d"]["head"] - 1) % w == 0 or r["n"] == 0
