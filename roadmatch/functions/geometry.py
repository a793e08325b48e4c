"""Plane geometry as Column expressions."""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F


def point_piece(px: Column, py: Column, ax: Column, ay: Column, bx: Column, by: Column) -> Column:
    """Distance of a point to the closed piece from a to b."""
    dx, dy = bx - ax, by - ay
    size = dx * dx + dy * dy
    along = F.when(size > 0, ((px - ax) * dx + (py - ay) * dy) / F.when(size > 0, size)).otherwise(F.lit(0.0))
    t = F.greatest(F.lit(0.0), F.least(F.lit(1.0), along))
    ex, ey = px - (ax + t * dx), py - (ay + t * dy)
    return F.sqrt(ex * ex + ey * ey)


def point_polyline(px: Column, py: Column, pts: Column) -> Column:
    """Distance of a point to a polyline (array of struct x, y); a single point is its own curve."""
    last = F.size(pts)
    at = lambda i: F.element_at(pts, i)
    pieces = F.transform(F.sequence(F.lit(1), F.greatest(last - 1, F.lit(1))), lambda i: point_piece(px, py, at(i)["x"], at(i)["y"], at(F.least(i + 1, last))["x"], at(F.least(i + 1, last))["y"]))
    return F.array_min(pieces)


def length_of(pts: Column) -> Column:
    """Length of a polyline."""
    steps = F.sequence(F.lit(2), F.greatest(F.size(pts), F.lit(2)))
    at = lambda i: F.element_at(pts, F.least(i, F.size(pts)))
    return F.aggregate(steps, F.lit(0.0), lambda a, i: a + F.hypot(at(i)["x"] - at(i - 1)["x"], at(i)["y"] - at(i - 1)["y"]))


def turn_between(ax: Column, ay: Column, bx: Column, by: Column) -> Column:
    """Angle between two headings, 0 to pi."""
    return F.abs(F.atan2(ax * by - ay * bx, ax * bx + ay * by))


def shape_turn(pts: Column) -> Column:
    """Sum of the angles at the inner points of a polyline."""
    inner = F.when(F.size(pts) > 2, F.sequence(F.lit(2), F.size(pts) - 1)).otherwise(F.expr("CAST(array() AS array<int>)"))
    at = lambda i: F.element_at(pts, i)
    return F.aggregate(
        inner, F.lit(0.0), lambda a, i: a + turn_between(at(i)["x"] - at(i - 1)["x"], at(i)["y"] - at(i - 1)["y"], at(i + 1)["x"] - at(i)["x"], at(i + 1)["y"] - at(i)["y"])
    )


def d_curve(d_point: Column, d_back: Column) -> Column:
    return F.greatest(d_point, d_back)


def frechet(a: Column, b: Column) -> Column:
    """Discrete Fréchet distance of two polylines, row by row over a."""
    gap = lambda p, q: F.hypot(p["x"] - q["x"], p["y"] - q["y"])
    none = F.expr("CAST(array() AS array<double>)")

    def row(before: Column, p: Column) -> Column:
        def cell(acc: Column, j: Column) -> Column:
            d = gap(p, F.element_at(b, j))
            left = F.when(j > 1, F.element_at(acc, -1))
            up = F.when(F.size(before) > 0, F.element_at(before, j))
            corner = F.when((F.size(before) > 0) & (j > 1), F.element_at(before, F.greatest(j - 1, F.lit(1))))
            reach = F.least(left, up, corner)  # nulls are left out
            return F.concat(acc, F.array(F.greatest(d, F.coalesce(reach, d))))

        return F.aggregate(F.sequence(F.lit(1), F.size(b)), none, cell)

    return F.element_at(F.aggregate(a, none, row), -1)


def project_local(lon: Column, lat: Column, lon0: float, lat0: float) -> tuple[Column, Column]:
    """Metres east and north of a reference point (equirectangular)."""
    metres = math.pi / 180 * 6_371_008.8
    return (lon - lon0) * (metres * math.cos(math.radians(lat0))), (lat - lat0) * metres


def wkt(pts: Column) -> Column:
    """LINESTRING text of a polyline, one decimal."""
    return F.concat(F.lit("LINESTRING ("), F.array_join(F.transform(pts, lambda p: F.format_string("%.1f %.1f", p["x"], p["y"])), ", "), F.lit(")"))
