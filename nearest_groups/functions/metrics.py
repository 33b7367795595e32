"""Distances between objects as Columns, with gaps to boxes, and their plain-number twins for the kernels.

Products are written as x*x, not pow, so that other engines give the same bits.
"""

from __future__ import annotations

import math
from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Metric:
    """A metric of the plane by its norm of the axis differences (both at least 0)."""

    name: str
    norm: Callable[[Column, Column], Column]
    number: Callable[[np.ndarray, np.ndarray], np.ndarray]

    def point(self, ax: Column, ay: Column, bx: Column, by: Column) -> Column:
        return self.norm(F.abs(ax - bx), F.abs(ay - by))

    def point_box(self, x: Column, y: Column, box: tuple[Column, Column, Column, Column]) -> Column:
        """Least distance from a point to a box (x_lo, y_lo, x_hi, y_hi)."""
        zero = F.lit(0.0)
        return self.norm(F.greatest(zero, box[0] - x, x - box[2]), F.greatest(zero, box[1] - y, y - box[3]))

    def box_box(self, a: tuple[Column, ...], b: tuple[Column, ...]) -> Column:
        zero = F.lit(0.0)
        return self.norm(F.greatest(zero, a[0] - b[2], b[0] - a[2]), F.greatest(zero, a[1] - b[3], b[1] - a[3]))

    def box_box_far(self, a: tuple[Column, ...], b: tuple[Column, ...]) -> Column:
        """Largest distance between a point of one box and a point of the other."""
        return self.norm(F.greatest(F.abs(a[2] - b[0]), F.abs(b[2] - a[0])), F.greatest(F.abs(a[3] - b[1]), F.abs(b[3] - a[1])))


L2 = Metric("l2", lambda dx, dy: F.sqrt(dx * dx + dy * dy), lambda dx, dy: np.sqrt(dx * dx + dy * dy))
L1 = Metric("l1", lambda dx, dy: dx + dy, lambda dx, dy: dx + dy)
LINF = Metric("linf", lambda dx, dy: F.greatest(dx, dy), np.maximum)


def lp(p: float) -> Metric:
    if p < 1:
        raise ValueError("p must be at least 1")
    return Metric(f"l{p:g}", lambda dx, dy: F.pow(F.pow(dx, F.lit(float(p))) + F.pow(dy, F.lit(float(p))), F.lit(1.0 / p)), lambda dx, dy: (dx**p + dy**p) ** (1 / p))


def get(name: str, p: float | None = None) -> Metric:
    if name == "lp":
        return lp(p or 2.0)
    return {"l2": L2, "l1": L1, "linf": LINF}[name]


EARTH_RADIUS_KM = 6371.0088


def great_circle(lon1: Column, lat1: Column, lon2: Column, lat2: Column) -> Column:
    """Kilometres along the great circle, by haversine; arguments in degrees."""
    dlat, dlon = F.radians(lat2 - lat1) / 2, F.radians(lon2 - lon1) / 2
    h = F.sin(dlat) * F.sin(dlat) + F.cos(F.radians(lat1)) * F.cos(F.radians(lat2)) * F.sin(dlon) * F.sin(dlon)
    return 2 * EARTH_RADIUS_KM * F.asin(F.least(F.lit(1.0), F.sqrt(h)))


def chord(lon: Column, lat: Column) -> tuple[Column, Column, Column]:
    """The point on the unit ball; straight distance there grows with the arc, so boxes on these axes bound it."""
    lo, la = F.radians(lon), F.radians(lat)
    return F.cos(la) * F.cos(lo), F.cos(la) * F.sin(lo), F.sin(la)


def vector_l2(a: Column, b: Column) -> Column:
    """Euclidean distance of two arrays of numbers, summed in order."""
    squares = F.zip_with(a, b, lambda x, y: (x.cast("double") - y.cast("double")) * (x.cast("double") - y.cast("double")))
    return F.sqrt(F.aggregate(squares, F.lit(0.0), lambda s, v: s + v))


def angular(a: Column, b: Column) -> Column:
    """Angle between two vectors, in radians; a metric on directions."""
    dot = lambda u, v: F.aggregate(F.zip_with(u, v, lambda x, y: x.cast("double") * y.cast("double")), F.lit(0.0), lambda s, t: s + t)
    cosine = dot(a, b) / F.sqrt(dot(a, a) * dot(b, b))
    return F.acos(F.greatest(F.lit(-1.0), F.least(F.lit(1.0), cosine)))
