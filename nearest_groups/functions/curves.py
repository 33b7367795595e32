"""Space-filling curve keys as Columns, and their numpy twins."""

from __future__ import annotations

import functools

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

MAX_ORDER = 31


def cell(v: Column, order: int) -> Column:
    """Coordinate in [0, 1) to a cell number; outside values are clamped."""
    n = 1 << order
    return F.least(F.lit(n - 1), F.greatest(F.lit(0), F.floor(v * float(n)))).cast("bigint")


#: Bits of both axes that one look into a table takes.
STRIDE = 4


@functools.cache
def _table(bits: int, turns: bool) -> str:
    """For each state and `bits` bits of x and of y: the state behind them * 4^STRIDE + their part of the key, as a constant array.

    A state says whether the axes are flipped (1) and swapped (2); the Z curve has only state 0.
    """
    out = []
    for state in range(4 if turns else 1):
        for place in range(1 << 2 * bits):
            now, part = state, 0
            for b in range(bits - 1, -1, -1):
                bx, by = place >> bits + b & 1, place >> b & 1
                if turns:
                    rx, ry = ((by, bx) if now & 2 else (bx, by)) if not now & 1 else ((1 - by, 1 - bx) if now & 2 else (1 - bx, 1 - by))
                    part = part * 4 + (3 * rx ^ ry)
                    now ^= 0 if ry else 2 | rx
                else:
                    part = part * 4 + by * 2 + bx
            out.append(now << 2 * STRIDE | part)
    return f"cast(split('{','.join(map(str, out))}', ',') as array<int>)"  # one literal, folded once for a plan


def _key(x: Column, y: Column, order: int, turns: bool) -> Column:
    """From the highest bits down, STRIDE at a time, by tables: no lambda, which Spark would interpret row by row."""
    cx, cy = cell(x, order), cell(y, order)
    state, key, left = F.lit(0), F.lit(0).cast("bigint"), order
    while left:
        bits = left % STRIDE or STRIDE
        left -= bits
        own = lambda c: F.call_function("shiftright", c, F.lit(left)).bitwiseAND(F.lit((1 << bits) - 1))  # noqa: E731, B023
        place = (state * (1 << 2 * bits) + own(cx) * (1 << bits) + own(cy)).cast("int")
        found = F.get(F.expr(_table(bits, turns)), place)
        key = key + F.call_function("shiftleft", found.bitwiseAND(F.lit((1 << 2 * STRIDE) - 1)).cast("bigint"), F.lit(2 * left))
        state = F.call_function("shiftright", found, F.lit(2 * STRIDE))
    return key


def hilbert(x: Column, y: Column, order: int = 16) -> Column:
    """Key along the Hilbert curve."""
    return _key(x, y, order, True)


def zorder(x: Column, y: Column, order: int = 16) -> Column:
    """Key along the Z curve: bits of both axes interleaved."""
    return _key(x, y, order, False)


def hilbert_number(x: np.ndarray, y: np.ndarray, order: int = 16) -> np.ndarray:
    n = 1 << order
    cx, cy = (np.clip(np.floor(np.asarray(v, float) * n), 0, n - 1).astype(np.int64) for v in (x, y))
    d = np.zeros_like(cx)
    for b in range(order - 1, -1, -1):
        s = np.int64(1) << b
        rx, ry = (cx & s) > 0, (cy & s) > 0
        d = d * 4 + ((3 * rx) ^ ry)
        cx, cy = cx & (s - 1), cy & (s - 1)
        flip = ~ry & rx
        cx, cy = np.where(flip, s - 1 - cx, cx), np.where(flip, s - 1 - cy, cy)
        cx, cy = np.where(ry, cx, cy), np.where(ry, cy, cx)
    return d


def zorder_number(x: np.ndarray, y: np.ndarray, order: int = 16) -> np.ndarray:
    n = 1 << order
    cx, cy = (np.clip(np.floor(np.asarray(v, float) * n), 0, n - 1).astype(np.int64) for v in (x, y))
    d = np.zeros_like(cx)
    for b in range(order - 1, -1, -1):
        d = d * 4 + ((cy >> b) & 1) * 2 + ((cx >> b) & 1)
    return d


def pick_order(points: DataFrame, start: int = 8, step: int = 4) -> int:
    """The least order tried at which there are as many keys as positions in every source; at most MAX_ORDER.

    All orders are counted in one pass.
    """
    orders = [*range(start, MAX_ORDER, step), MAX_ORDER]
    counts = points.groupBy("source").agg(F.count_distinct("x", "y").alias("positions"), *[F.count_distinct(cell(F.col("x"), o), cell(F.col("y"), o)).alias(f"o{o}") for o in orders])
    row = counts.agg(*[F.min(F.col(f"o{o}") == F.col("positions")).alias(f"o{o}") for o in orders]).first()
    return next((o for o in orders if row[f"o{o}"]), MAX_ORDER)
