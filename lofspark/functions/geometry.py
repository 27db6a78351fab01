"""Distances to points, boxes and faces as column expressions; everything stays in whole-stage code."""

from __future__ import annotations

from collections.abc import Sequence
from functools import reduce

from pyspark.sql import Column
from pyspark.sql import functions as F


def square_distance(a: Sequence[Column], b: Sequence[Column]) -> Column:
    """Squared Euclidean distance, summed in the order of the dimensions (so that ties agree between engines)."""
    return reduce(lambda s, t: s + t, [(x - y) * (x - y) for x, y in zip(a, b, strict=True)])


def euclid(a: Sequence[Column], b: Sequence[Column]) -> Column:
    """Euclidean distance."""
    return F.sqrt(square_distance(a, b))


def farthest(point: Sequence[Column], lo: Sequence[Column], hi: Sequence[Column]) -> Column:
    """Distance to the farthest place of an axis-parallel box."""
    return F.sqrt(reduce(lambda s, t: s + t, [_sq(F.greatest(F.abs(x - a), F.abs(x - b))) for x, a, b in zip(point, lo, hi, strict=True)]))


def nearest(point: Sequence[Column], lo: Sequence[Column], hi: Sequence[Column], mode: str = "clamped", axis: int | None = None) -> Column:
    """Distance to the nearest place of a box; ``mode="perp"`` takes the distance along ``axis`` only, a lower bound."""
    gaps = [F.greatest(a - x, x - b, F.lit(0.0)) for x, a, b in zip(point, lo, hi, strict=True)]
    if mode == "perp" and axis is not None:
        return gaps[axis]
    return F.sqrt(reduce(lambda s, t: s + t, [_sq(g) for g in gaps]))


def _sq(c: Column) -> Column:
    return c * c


def cell_side(ct: float, cp: float, d: int, shrink: float = 1e-9) -> float:
    """Side of a cell whose diagonal is ct * cp / 2, a little less so that the bound is strict."""
    return ct * cp / (2 * d**0.5) * (1 - shrink)


def cell_code(columns: Sequence[Column], side: float) -> list[Column]:
    """Whole-number cell coordinates."""
    return [F.floor(c / F.lit(side)) for c in columns]
