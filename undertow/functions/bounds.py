"""Window arithmetic and the limits that keep matching free of false dismissals. Positions count from 1."""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F


def min_included(length: int, w: int) -> int:
    """Fewest whole disjoint windows that any slice of ``length`` holds."""
    return (length + 1) // w - 1


def included_windows(off: Column, length: int, w: int) -> Column:
    """Whole disjoint windows inside the slice that starts at ``off``."""
    first = F.floor((off + w - 2) / w)
    return F.greatest(F.lit(0), F.floor((off + length - 1) / w) - first).cast("bigint")


def decompose(off: Column, length: int, w: int) -> Column:
    """Head length, first whole window, number of whole windows and tail length of a slice."""
    first = F.floor((off + w - 2) / w).cast("bigint")
    n = included_windows(off, length, w)
    head = F.least(F.lit(length).cast("bigint"), first * w - (off - 1))
    return F.struct(head.alias("head"), first.alias("first_window"), n.alias("windows"), (length - head - n * w).alias("tail"))


def max_window_ddm(min_length: int) -> int:
    """Largest window of data cut into disjoint windows, for queries of ``min_length`` or more."""
    return (min_length + 1) // 2


def max_window_sdm(min_length: int) -> int:
    """Largest window of data cut into sliding windows."""
    return min_length


def pieces_ddm(length: int, w: int) -> int:
    """The number of pieces that divides the squared tolerance; raises where the window is too large for it."""
    p = min_included(length, w)
    if p < 1:
        raise ValueError(f"windows of {w} are too large for queries of {length}: at most {max_window_ddm(length)}")
    return p


def pieces_sdm(length: int, w: int) -> int:
    if length < w:
        raise ValueError(f"windows of {w} are too large for queries of {length}: at most {max_window_sdm(length)}")
    return length // w


def probe_radius(eps: float, p: int) -> float:
    return eps / math.sqrt(p)


def slack(f: int, w: int, most_norm: float, radius: float) -> float:
    """What rounding can add to the distance of two feature points: a dot product of ``w`` terms on either side in
    each of ``f`` coordinates, and the radius itself."""
    u = 2.0**-53
    return 2 * math.sqrt(f) * (w + 2) * u * most_norm + (f + 4) * u * radius
