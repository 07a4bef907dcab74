"""Plane geometry as Column expressions: everything stays in generated code."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def dist2d(x1: Column, y1: Column, x2: Column, y2: Column) -> Column:
    dx, dy = x1 - x2, y1 - y2
    return F.sqrt(dx * dx + dy * dy)


def lerp(a: Column, b: Column, at: Column, lo: Column, hi: Column) -> Column:
    return a + (b - a) * (at - lo) / (hi - lo)


def segment_distance2(px: Column, py: Column, ax: Column, ay: Column, bx: Column, by: Column) -> Column:
    """Squared distance of a point to a segment."""
    dx, dy = bx - ax, by - ay
    norm = dx * dx + dy * dy
    s = F.when(norm > 0, F.greatest(F.lit(0.0), F.least(F.lit(1.0), ((px - ax) * dx + (py - ay) * dy) / norm))).otherwise(F.lit(0.0))
    qx, qy = ax + s * dx - px, ay + s * dy - py
    return qx * qx + qy * qy


def vector_distance(xs1: Column, ys1: Column, xs2: Column, ys2: Column) -> Column:
    """Euclidean distance of two trajectories over all coordinates."""
    sq = lambda a, b: F.aggregate(F.zip_with(a, b, lambda p, q: (p - q) * (p - q)), F.lit(0.0), lambda s, v: s + v)
    return F.sqrt(sq(xs1, xs2) + sq(ys1, ys2))


def largest_gap(xs1: Column, ys1: Column, xs2: Column, ys2: Column) -> Column:
    """Largest per-tick distance of two trajectories."""
    x = F.zip_with(xs1, xs2, lambda p, q: (p - q) * (p - q))
    y = F.zip_with(ys1, ys2, lambda p, q: (p - q) * (p - q))
    return F.sqrt(F.array_max(F.zip_with(x, y, lambda p, q: p + q)))


def colocated(xs1: Column, ys1: Column, xs2: Column, ys2: Column, delta: float) -> Column:
    return largest_gap(xs1, ys1, xs2, ys2) <= delta
