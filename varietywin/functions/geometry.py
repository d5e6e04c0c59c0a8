"""Distances and window predicates as columns."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

EARTH_M = 6371008.8


def squared(ax: Column, ay: Column, bx: Column, by: Column) -> Column:
    return (ax - bx) * (ax - bx) + (ay - by) * (ay - by)


def distance(metric: str, ax: Column, ay: Column, bx: Column, by: Column) -> Column:
    """haversine takes degrees (x longitude) and gives metres."""
    if metric == "euclid":
        return F.sqrt(squared(ax, ay, bx, by).cast("double"))
    if metric == "manhattan":
        return (F.abs(ax - bx) + F.abs(ay - by)).cast("double")
    if metric == "chebyshev":
        return F.greatest(F.abs(ax - bx), F.abs(ay - by)).cast("double")
    if metric == "haversine":
        half = lambda u, v: F.pow(F.sin((F.radians(u) - F.radians(v)) / 2), 2)
        h = half(ay, by) + F.cos(F.radians(ay)) * F.cos(F.radians(by)) * half(ax, bx)
        return 2 * EARTH_M * F.asin(F.sqrt(F.least(F.lit(1.0), h)))
    raise ValueError(metric)


def within(metric: str, delta: float, ax: Column, ay: Column, bx: Column, by: Column) -> Column:
    """distance <= delta; exact for integer coordinates under the Euclidean metric."""
    if metric == "euclid":
        return squared(ax, ay, bx, by) <= F.lit(delta) * F.lit(delta)
    return distance(metric, ax, ay, bx, by) <= F.lit(delta)


def fits(x_lo: Column, x_hi: Column, y_lo: Column, y_hi: Column, a: float, b: float) -> Column:
    """Boxes of a x b around the points share a spot iff their bounding box fits the window."""
    return (x_hi - x_lo <= a) & (y_hi - y_lo <= b)


def in_box(x: Column, y: Column, x_lo: Column, x_hi: Column, y_lo: Column, y_hi: Column) -> Column:
    return (x >= x_lo) & (x <= x_hi) & (y >= y_lo) & (y <= y_hi)
