"""Lower bounds for the rest of a trip, in the same integers as arc costs (mm, ms)."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def straight(x: Column, y: Column, tx: Column, ty: Column) -> Column:
    """Straight-line length, rounded down."""
    return F.floor(10 * F.sqrt(((tx - x) * (tx - x) + (ty - y) * (ty - y)).cast("double"))).cast("long")


def at_speed(length: Column, speed: Column) -> Column:
    """Time for a length at a speed in km/h, rounded down: a lower bound for the fastest speed, an approximation for the mean."""
    return F.floor((36 * length) / (10 * speed)).cast("long")


def estimate(criterion: str, heuristic: str, x: Column, y: Column, tx: Column, ty: Column, vmax: Column, vavg: Column) -> Column:
    if heuristic == "zero":
        return F.lit(0).cast("long")
    h = straight(x, y, tx, ty)
    if criterion == "distance":
        return h
    return at_speed(h, vavg if heuristic == "average" else vmax)
