"""Group distance: how far the members are apart (spread), how far the query is from them (reach), and both combined.

Every function is monotone in the distances it takes, so box gaps in place of distances give lower bounds.
"""

from __future__ import annotations

import itertools
import math
from collections.abc import Sequence
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

from nearest_groups.functions.metrics import L2, Metric


def _fold(how: str, parts: Sequence[Column]) -> Column:
    if len(parts) == 1:
        return parts[0]
    if how == "max":
        return F.greatest(*parts)
    if how == "min":
        return F.least(*parts)
    total = parts[0]
    for p in parts[1:]:
        total = total + p
    return total / float(len(parts)) if how == "avg" else total


def fold_number(how: str, parts: Sequence):
    """The same on numbers or arrays."""
    if how in ("max", "min"):
        f = np.maximum if how == "max" else np.minimum
        out = parts[0]
        for p in parts[1:]:
            out = f(out, p)
        return out
    total = parts[0]
    for p in parts[1:]:
        total = total + p
    return total / len(parts) if how == "avg" else total


@dataclass(frozen=True)
class Measure:
    """combine: 'sum', 'max' or ('weighted', alpha, beta) for alpha*spread + beta*reach."""

    combine: str | tuple = "sum"
    spread: str = "max"
    reach: str = "min"

    def __post_init__(self):
        kind = self.combine if isinstance(self.combine, str) else self.combine[0]
        if kind not in ("sum", "max", "weighted") or self.spread not in ("max", "sum", "avg", "min") or self.reach not in ("max", "sum", "avg", "min"):
            raise ValueError(f"no such measure: {self}")
        if kind == "weighted" and (min(self.combine[1:]) < 0 or max(self.combine[1:]) <= 0):
            raise ValueError("weights must be at least 0, one of them over 0")

    monotone = True

    def of(self, spread, reach, lib=None):
        """The combination of Columns, numbers or arrays."""
        if self.combine == "sum":
            return spread + reach
        if self.combine == "max":
            return F.greatest(spread, reach) if isinstance(spread, Column) else np.maximum(spread, reach)
        return self.combine[1] * spread + self.combine[2] * reach

    def radius_factor(self, m: int) -> float:
        """A member of a group at distance d lies within this factor times d of the query; inf switches the filter off."""
        if isinstance(self.combine, tuple):
            low = min(self.combine[1:])
            return math.inf if low == 0 else Measure("sum", self.spread, self.reach).radius_factor(m) / low
        if self.reach in ("max", "sum"):
            return 1.0
        if self.spread in ("max", "sum"):
            one = 1.0
        elif self.spread == "avg":
            one = max(1.0, m * (m - 1) / 2)
        elif m <= 2:
            one = 1.0
        else:
            one = float(m) if self.reach == "avg" else math.inf
        return 2 * one if self.combine == "max" else one

    def bounds_pairs(self) -> bool:
        """Whether every pair of a group within a cutoff is within some distance."""
        return self.spread in ("max", "sum") and not (isinstance(self.combine, tuple) and self.combine[1] == 0)

    def spread_limit(self, cutoff, reach):
        """Largest pair distance of a group within the cutoff whose reach is at least the given one. Columns or numbers."""
        if isinstance(self.combine, tuple):
            return (cutoff - self.combine[2] * reach) / self.combine[1]
        return cutoff if self.combine == "max" else cutoff - reach


DEFAULT = Measure()


def spread(points: Sequence[tuple[Column, Column]], how: str = "max", metric: Metric = L2) -> Column:
    """Over all pairs of members; 0 for one member."""
    pairs = [metric.point(a[0], a[1], b[0], b[1]) for a, b in itertools.combinations(points, 2)]
    return _fold(how, pairs) if pairs else F.lit(0.0)


def reach(q: tuple[Column, Column], points: Sequence[tuple[Column, Column]], how: str = "min", metric: Metric = L2) -> Column:
    return _fold(how, [metric.point(q[0], q[1], p[0], p[1]) for p in points])


def distance(q: tuple[Column, Column], points: Sequence[tuple[Column, Column]], measure: Measure = DEFAULT, metric: Metric = L2) -> Column:
    return measure.of(spread(points, measure.spread, metric), reach(q, points, measure.reach, metric))


def group_distance(members: Column, qx: Column, qy: Column) -> Column:
    """Default measure of array<struct<x, y>> whose length is data: greatest pair distance plus least distance to the query."""
    far = F.array_max(F.transform(members, lambda a: F.array_max(F.transform(members, lambda b: L2.point(a["x"], a["y"], b["x"], b["y"])))))
    near = F.array_min(F.transform(members, lambda a: L2.point(qx, qy, a["x"], a["y"])))
    return far + near
