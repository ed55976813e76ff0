"""Choice of method, window and access path before Spark sees a plan."""

from __future__ import annotations

from dataclasses import dataclass

from undertow.functions.bounds import max_window_ddm, max_window_sdm, pieces_ddm, pieces_sdm, probe_radius


@dataclass(frozen=True)
class MatchPlan:
    method: str  # ddm_point, ddm_box, sdm or scan
    w: int
    f: int
    kind: str
    p: int
    radius: float
    boxes: int | None
    layout: str


def power_of_two_below(n: int) -> int:
    return 1 << (n.bit_length() - 1)


def plan_match(min_length: int, length: int, eps: float, method: str = "ddm_box", kind: str = "haar", f: int = 6, w: int | None = None, hit_share: float | None = None, boxes: int | None = 4, layout: str = "str") -> MatchPlan:
    """The largest window that ``min_length`` allows (for Haar rounded down to a power of two), the number of pieces
    and the radius. ``hit_share``, an estimate of the share of index points that a probe returns, turns the plan
    into a scan from one half on: then the filter costs more than it saves."""
    most = max_window_sdm(min_length) if method == "sdm" else max_window_ddm(min_length)
    if w is not None and w > most:
        raise ValueError(f"a window of {w} is too large: queries of {min_length} allow {most}")
    w = w or (power_of_two_below(most) if kind == "haar" else most)
    p = pieces_sdm(length, w) if method == "sdm" else pieces_ddm(length, w)
    if hit_share is not None and hit_share >= 0.5:
        method = "scan"
    return MatchPlan(method, w, f, kind, p, probe_radius(eps, p), boxes if method == "ddm_box" else None, layout)
