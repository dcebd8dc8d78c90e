"""Distances, grid cells and Morton codes as column expressions."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

METRICS = ("euclidean", "euclidean_double", "manhattan", "chebyshev", "haversine")
EARTH_M = 6_371_000.0


def _long(c: Column) -> Column:
    return c.cast("long")


def distance(metric: str, x1: Column, y1: Column, x2: Column, y2: Column) -> Column:
    """Distance of two points; haversine takes x as longitude and y as latitude in degrees and gives metres."""
    if metric in ("euclidean", "euclidean_double"):
        return F.sqrt((x1 - x2).cast("double") * (x1 - x2) + (y1 - y2).cast("double") * (y1 - y2))
    if metric == "manhattan":
        return F.abs(x1 - x2) + F.abs(y1 - y2)
    if metric == "chebyshev":
        return F.greatest(F.abs(x1 - x2), F.abs(y1 - y2))
    if metric == "haversine":
        a, b = F.radians(y1), F.radians(y2)
        h = F.pow(F.sin((b - a) / 2), 2) + F.cos(a) * F.cos(b) * F.pow(F.sin(F.radians(x2 - x1) / 2), 2)
        return F.lit(2 * EARTH_M) * F.asin(F.sqrt(F.least(F.lit(1.0), h)))
    raise ValueError(f"unknown metric {metric!r}; there are {METRICS}")


def within(metric: str, x1: Column, y1: Column, x2: Column, y2: Column, eps: float) -> Column:
    """Whether the distance is eps or less; exact in whole numbers for the default metric."""
    if metric == "euclidean":
        dx, dy = _long(x1) - _long(x2), _long(y1) - _long(y2)
        return dx * dx + dy * dy <= F.lit(int(eps) * int(eps)).cast("long")
    return distance(metric, x1, y1, x2, y2) <= F.lit(eps)


def cell(c: Column, side: float) -> Column:
    """The cell of a coordinate, also of a negative one."""
    return F.floor(c / F.lit(side)).cast("long")


def morton(ix: Column, iy: Column, bits: int) -> Column:
    """The bits of two cell numbers, interleaved; a parent's code is the code shifted right by two."""
    one, code = F.lit(1).cast("long"), F.lit(0).cast("long")
    for b in range(bits):
        for c, at in ((ix, 2 * b), (iy, 2 * b + 1)):
            code = code.bitwiseOR(F.shiftleft(F.shiftright(c.cast("long"), b).bitwiseAND(one), at))
    return code


def unmorton(code: Column, bits: int) -> tuple[Column, Column]:
    """The two cell numbers of a Morton code."""
    one, ix, iy = F.lit(1).cast("long"), F.lit(0).cast("long"), F.lit(0).cast("long")
    for b in range(bits):
        ix = ix.bitwiseOR(F.shiftleft(F.shiftright(code, 2 * b).bitwiseAND(one), b))
        iy = iy.bitwiseOR(F.shiftleft(F.shiftright(code, 2 * b + 1).bitwiseAND(one), b))
    return ix, iy
