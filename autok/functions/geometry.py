"""Geometry of vectors and boxes as column expressions over array<double>."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def total(values: Column) -> Column:
    return F.aggregate(values, F.lit(0.0), lambda a, x: a + x)


def norm(v: Column) -> Column:
    return F.sqrt(total(F.transform(v, lambda x: x * x)))


def distance(a: Column, b: Column) -> Column:
    return F.sqrt(total(F.zip_with(a, b, lambda x, y: (x - y) * (x - y))))


def center(mins: Column, maxes: Column) -> Column:
    return F.zip_with(mins, maxes, lambda a, b: (a + b) / 2)


def min_dist(amin: Column, amax: Column, bmin: Column, bmax: Column) -> Column:
    """Least distance of two axis-parallel boxes; 0 if they touch or overlap."""
    gap = F.zip_with(F.zip_with(amin, bmax, lambda x, y: x - y), F.zip_with(bmin, amax, lambda x, y: x - y), lambda p, q: F.greatest(F.lit(0.0), p, q))
    return norm(gap)


def delta_g(ag: Column, bg: Column) -> Column:
    return distance(ag, bg)


def delta_c(amin: Column, amax: Column, bmin: Column, bmax: Column) -> Column:
    return distance(center(amin, amax), center(bmin, bmax))


def diagonal(mins: Column, maxes: Column) -> Column:
    return distance(mins, maxes)


def union_sse(n1: Column, g1: Column, s1: Column, n2: Column, g2: Column, s2: Column) -> Column:
    """Squared error of a union from the parts' counts, means and squared errors."""
    between = total(F.zip_with(g1, g2, lambda x, y: (x - y) * (x - y)))
    return s1 + s2 + n1 * n2 / (n1 + n2) * between


def union_mean(n1: Column, g1: Column, n2: Column, g2: Column) -> Column:
    return F.zip_with(g1, g2, lambda x, y: (n1 * x + n2 * y) / (n1 + n2))


def within(features: list[Column], mins: list[float], maxes: list[float]) -> Column:
    """Range predicate of a box, one pushed comparison per side."""
    out = F.lit(True)
    for f, lo, hi in zip(features, mins, maxes, strict=True):
        out = out & (f >= lo) & (f <= hi)
    return out
