"""Column builders for distances, diameters and answer windows.

Coordinates are scalar columns, so the expressions stay in generated code.  The
l2 forms give squared distances: whole numbers for whole coordinates.
"""

from __future__ import annotations

import math
from functools import reduce

from pyspark.sql import Column
from pyspark.sql import functions as F

METRICS = ("l1", "l2", "linf")


def distance(a: list[Column], b: list[Column], metric: str = "l2") -> Column:
    """Distance of two points; squared for l2."""
    gaps = [x - y for x, y in zip(a, b, strict=True)]
    if metric == "l2":
        return reduce(lambda s, g: s + g * g, gaps[1:], gaps[0] * gaps[0])
    sizes = [F.abs(g) for g in gaps]
    if metric == "l1":
        return reduce(lambda s, g: s + g, sizes[1:], sizes[0])
    if metric == "linf":
        return sizes[0] if len(sizes) == 1 else F.greatest(*sizes)
    raise ValueError(metric)


def group_diameter(members: list[list[Column]], metric: str = "l2") -> Column:
    """Largest pairwise distance of m points; squared for l2; 0 for one point."""
    pairs = [distance(a, b, metric) for i, a in enumerate(members) for b in members[i + 1 :]]
    return F.lit(0).cast("long") if not pairs else pairs[0] if len(pairs) == 1 else F.greatest(*pairs)


def distance_of_arrays(a: Column, b: Column, metric: str = "l2") -> Column:
    """The same over array columns of any length."""
    gaps = F.zip_with(a, b, lambda x, y: x - y)
    zero = F.lit(0.0)
    if metric == "l2":
        return F.aggregate(gaps, zero, lambda s, g: s + g * g)
    if metric == "l1":
        return F.aggregate(gaps, zero, lambda s, g: s + F.abs(g))
    return F.aggregate(gaps, zero, lambda s, g: F.greatest(s, F.abs(g)))


def box_gap(lo_a: list[Column], hi_a: list[Column], lo_b: list[Column], hi_b: list[Column], metric: str = "l2") -> Column:
    """Smallest distance of two boxes; squared for l2."""
    gaps = [F.greatest(la - hb, lb - ha, F.lit(0)) for la, ha, lb, hb in zip(lo_a, hi_a, lo_b, hi_b, strict=True)]
    zero = [F.lit(0)] * len(gaps)
    return distance(gaps, zero, metric)


def cell_of(axis: Column, side: int | Column) -> Column:
    """Index of the grid cell of this side that holds a whole coordinate, also below zero."""
    return F.floor(axis / side).cast("long")


def side_for(bound: int, metric: str = "l2") -> int:
    """Whole grid side at least as long as a distance bound (squared for l2)."""
    if metric != "l2":
        return max(1, int(bound))
    r = math.isqrt(int(bound))
    return max(1, r + (r * r < bound))


def answer_window(points: list[tuple], metric: str = "linf") -> dict:
    """Window of a group: linf gives the bounding square, l1 (two axes) the square turned by 45 degrees.

    For l2 the result is the bounding box with the diameter: a set of diameter D need not fit a circle of diameter D.
    """
    if metric == "l1" and len(points[0]) == 2:
        points = [(x + y, x - y) for x, y in points]
    lo, hi = [min(a) for a in zip(*points, strict=True)], [max(a) for a in zip(*points, strict=True)]
    out = {"metric": metric, "turned": metric == "l1" and len(lo) == 2, "lo": lo, "hi": hi}
    if metric == "l2":
        out["diameter"] = max((math.dist(a, b) for a in points for b in points), default=0.0)
    else:
        out["diameter"] = max(h - b for b, h in zip(lo, hi, strict=True))
    return out
