"""Plane geometry as column expressions."""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F


def distance(x1: Column, y1: Column, x2: Column, y2: Column) -> Column:
    return F.sqrt((x1 - x2) * (x1 - x2) + (y1 - y2) * (y1 - y2))


def along(px: Column, py: Column, ax: Column, ay: Column, bx: Column, by: Column) -> Column:
    """Place of the nearest point of segment a-b to p, from 0 at a to 1 at b; 0 for a segment without length."""
    dx, dy = bx - ax, by - ay
    size = dx * dx + dy * dy
    t = F.when(size > 0, ((px - ax) * dx + (py - ay) * dy) / size).otherwise(0.0)
    return F.greatest(F.lit(0.0), F.least(F.lit(1.0), t))


def point_segment_distance(px: Column, py: Column, ax: Column, ay: Column, bx: Column, by: Column) -> Column:
    t = along(px, py, ax, ay, bx, by)
    return distance(px, py, ax + t * (bx - ax), ay + t * (by - ay))


def circle_segment_entry(cx: Column, cy: Column, r: Column, ax: Column, ay: Column, bx: Column, by: Column) -> Column:
    """Distance from a along a-b to the first point inside the circle; 0 if a is inside, null if the segment misses it."""
    dx, dy = bx - ax, by - ay
    length = F.sqrt(dx * dx + dy * dy)
    fx, fy = ax - cx, ay - cy
    inside = fx * fx + fy * fy <= r * r
    safe = F.when(length > 0, length)
    b = (fx * dx + fy * dy) / safe
    disc = b * b - (fx * fx + fy * fy - r * r)
    root = -b - F.sqrt(F.when(disc >= 0, disc))
    return F.when(inside, 0.0).when((root >= 0) & (root <= length), root)


def hex_cell(x: Column, y: Column, radius: float) -> tuple[Column, Column]:
    """Axial coordinates (q, r) of the hexagon (pointed top, centre to corner = radius) that holds a point."""
    q = (x * math.sqrt(3.0) / 3.0 - y / 3.0) / radius
    r = (y * 2.0 / 3.0) / radius
    s = -q - r
    rq, rr, rs = (F.floor(v + 0.5) for v in (q, r, s))
    dq, dr, ds = F.abs(rq - q), F.abs(rr - r), F.abs(rs - s)
    cell_q = F.when((dq > dr) & (dq > ds), -rr - rs).otherwise(rq)
    cell_r = F.when((dq > dr) & (dq > ds), rr).when(dr > ds, -rq - rs).otherwise(rr)
    return cell_q.cast("int"), cell_r.cast("int")


def hex_center(q: Column, r: Column, radius: float) -> tuple[Column, Column]:
    return radius * math.sqrt(3.0) * (q + r / 2.0), radius * 1.5 * r.cast("double")


HEX_SIDES = ((1, 0), (1, -1), (0, -1), (-1, 0), (-1, 1), (0, 1))


def hex_distance(q1: Column, r1: Column, q2: Column, r2: Column) -> Column:
    return (F.abs(q1 - q2) + F.abs(r1 - r2) + F.abs(q1 + r1 - q2 - r2)) / 2
