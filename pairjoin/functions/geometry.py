"""Plane geometry as Column builders; integers in, integers out."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def d2(ax: Column, ay: Column, bx: Column, by: Column) -> Column:
    """Squared distance, exact for coordinates up to 2^30."""
    return (ax - bx) * (ax - bx) + (ay - by) * (ay - by)


def dist(squared: Column) -> Column:
    return F.round(F.sqrt(squared.cast("double")), 6)


def axis_gap(v: Column, lo: Column, hi: Column) -> Column:
    """How far ``v`` is outside of [lo, hi]."""
    return F.greatest(lo - v, v - hi, F.lit(0).cast("long"))


def min_d2_to_rect(x: Column, y: Column, xlo: Column, ylo: Column, xhi: Column, yhi: Column) -> Column:
    gx, gy = axis_gap(x, xlo, xhi), axis_gap(y, ylo, yhi)
    return gx * gx + gy * gy


def in_box(x: Column, y: Column, box: tuple[int, int, int, int]) -> Column:
    return x.between(box[0], box[2]) & y.between(box[1], box[3])


def within(x: Column, y: Column, cx: int, cy: int, radius: int) -> Column:
    """Inside a circle; the box around it can be pushed down to a scan."""
    return in_box(x, y, (cx - radius, cy - radius, cx + radius, cy + radius)) & (d2(x, y, F.lit(cx), F.lit(cy)) <= radius * radius)
