"""Plane geometry as column arithmetic, so that it stays inside generated code."""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Metres in a degree of latitude.
DEGREE_M = 111_320.0


def to_plane(lon: Column, lat: Column, lon0: float, lat0: float) -> tuple[Column, Column]:
    """Local equirectangular metres around (lon0, lat0)."""
    return (lon - lon0) * (DEGREE_M * math.cos(math.radians(lat0))), (lat - lat0) * DEGREE_M


def to_degrees(x: Column, y: Column, lon0: float, lat0: float) -> tuple[Column, Column]:
    return x / (DEGREE_M * math.cos(math.radians(lat0))) + lon0, y / DEGREE_M + lat0


def distance(dx: Column, dy: Column) -> Column:
    return F.sqrt(dx * dx + dy * dy)


def heading(dx: Column, dy: Column) -> Column:
    """Degrees from the x axis, counter-clockwise."""
    return F.degrees(F.atan2(dy, dx))


def wrapped(degrees: Column) -> Column:
    """A difference of headings brought to -180 .. 180."""
    return F.pmod(degrees + 180.0, F.lit(360.0)) - 180.0


def crossing(ax: Column, ay: Column, bx: Column, by: Column, px: Column, py: Column, tx: Column, ty: Column) -> dict[str, Column]:
    """How a link a-b meets the line through p that stands on the tangent t.

    ``hit`` says whether it meets it (an end on the line counts as beyond it, so a fix on the line counts once), ``offset`` is where,
    growing from the left of the road to its right, and ``cos`` is the cosine of the angle between link and road.
    """
    a = (ax - px) * tx + (ay - py) * ty
    b = (bx - px) * tx + (by - py) * ty
    la = (ay - py) * tx - (ax - px) * ty
    lb = (by - py) * tx - (bx - px) * ty
    part = F.try_divide(a, a - b)
    return {
        "hit": (a < 0) != (b < 0),
        "offset": -(la * (1 - part) + lb * part),
        "part": part,
        "cos": F.try_divide(b - a, distance(bx - ax, by - ay)),
    }


def cos_of(degrees: float) -> float:
    return math.cos(math.radians(degrees))


def cell(v: Column, size: float) -> Column:
    return F.floor(v / size).cast("long")


def cells(lo_x: Column, hi_x: Column, lo_y: Column, hi_y: Column, reach: float, size: float) -> Column:
    """All cells that a box, widened by ``reach``, touches: an array of (cx, cy)."""
    xs = F.sequence(cell(lo_x - reach, size), cell(hi_x + reach, size))
    ys = F.sequence(cell(lo_y - reach, size), cell(hi_y + reach, size))
    return F.flatten(F.transform(xs, lambda x: F.transform(ys, lambda y: F.struct(x.alias("cx"), y.alias("cy")))))
