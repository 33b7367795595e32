"""Bounds of the group distance from boxes. A box is a tuple of Columns (x_lo, y_lo, x_hi, y_hi)."""

from __future__ import annotations

import itertools
from collections.abc import Sequence

from pyspark.sql import Column
from pyspark.sql import functions as F

from nearest_groups.functions.measures import DEFAULT, Measure, _fold
from nearest_groups.functions.metrics import L2, Metric

Box = tuple[Column, Column, Column, Column]


def point_gap(x: Column, y: Column, box: Box, metric: Metric = L2) -> Column:
    return metric.point_box(x, y, box)


def box_gap(a: Box, b: Box, metric: Metric = L2) -> Column:
    return metric.box_box(a, b)


def _floor(gaps: Sequence[Column], boxes: Sequence[Box], measure: Measure, metric: Metric, mode: str) -> Column:
    pairs = [metric.box_box(a, b) for a, b in itertools.combinations(boxes, 2)]
    low = measure.of(_fold(measure.spread, pairs) if pairs else F.lit(0.0), _fold(measure.reach, gaps))
    factor = measure.radius_factor(len(boxes))
    if mode == "tight" and factor != float("inf"):
        low = F.greatest(low, _fold("max", gaps) / factor)
    return low


def floor_point(q: tuple[Column, Column], boxes: Sequence[Box], measure: Measure = DEFAULT, metric: Metric = L2, mode: str = "paper") -> Column:
    """No group with one member in each box is nearer to q. mode 'tight' adds the bound by the farthest box."""
    return _floor([metric.point_box(q[0], q[1], b) for b in boxes], boxes, measure, metric, mode)


def floor_cell(cell: Box, boxes: Sequence[Box], measure: Measure = DEFAULT, metric: Metric = L2, mode: str = "paper") -> Column:
    """The same for every query inside a cell's box."""
    return _floor([metric.box_box(cell, b) for b in boxes], boxes, measure, metric, mode)


def ceiling_point(q: tuple[Column, Column], boxes: Sequence[Box], measure: Measure = DEFAULT, metric: Metric = L2) -> Column:
    """No group with one member in each box is farther from q."""
    dot = (q[0], q[1], q[0], q[1])
    pairs = [metric.box_box_far(a, b) for a, b in itertools.combinations(boxes, 2)]
    return measure.of(_fold(measure.spread, pairs) if pairs else F.lit(0.0), _fold(measure.reach, [metric.box_box_far(dot, b) for b in boxes]))


def partial(q: tuple[Column, Column], chosen: Sequence[Box], pending: Sequence[Box], measure: Measure = DEFAULT, metric: Metric = L2, mode: str = "completed") -> Column:
    """Bound of a set in the making. 'completed' counts the parents that still stand for the rest, so it holds for
    every completion; 'as_printed' looks at the chosen alone, which for three or more sources can exceed the final value."""
    return floor_point(q, [*chosen, *pending] if mode == "completed" else chosen, measure, metric)


#: What is within this of a bound is looked at one by one by the checks of bounds, which allow 1e-12.
DOUBT = 5e-13


def nearest_in(x: Column, y: Column, box: Box) -> Column:
    """Distance from a point to the place of the box nearest to it: the check's own form of point_gap."""
    return L2.point(x, y, F.greatest(box[0], F.least(x, box[2])), F.greatest(box[1], F.least(y, box[3])))


def farthest_in(x: Column, y: Column, box: Box) -> Column:
    return L2.norm(F.greatest(F.abs(x - box[0]), F.abs(x - box[2])), F.greatest(F.abs(y - box[1]), F.abs(y - box[3])))


def cell_cutoff(k_th: Column) -> Column:
    """Aggregate over a cell's queries: the largest k-th distance, infinite while a query has fewer than k groups (null)."""
    return F.max(F.coalesce(k_th, F.lit(float("inf"))))


def area(box: Box) -> Column:
    return (box[2] - box[0]) * (box[3] - box[1])
