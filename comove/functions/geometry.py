"""Column functions of the plane."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def sq_dist(ax: Column, ay: Column, bx: Column, by: Column) -> Column:
    return (ax - bx) * (ax - bx) + (ay - by) * (ay - by)


def heading(dx: Column, dy: Column) -> Column:
    """Degrees from east, counter-clockwise, 0 to 360."""
    return F.pmod(F.degrees(F.atan2(dy, dx)) + 360, F.lit(360.0))


def speed(dx: Column, dy: Column, dt: Column) -> Column:
    return F.hypot(dx.cast("double"), dy.cast("double")) / dt
