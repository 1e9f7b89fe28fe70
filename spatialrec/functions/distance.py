"""Distances and travel penalties as column expressions."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

DIAGONAL = 1024 * 2**0.5  # of the plane


def euclid(ax, ay, bx, by) -> Column:
    dx, dy = (ax - bx).cast("double"), (ay - by).cast("double")
    return F.sqrt(dx * dx + dy * dy)


def manhattan(ax, ay, bx, by) -> Column:
    return (F.abs(ax - bx) + F.abs(ay - by)).cast("double")


def haversine(alat, alon, blat, blon, radius: float = 3958.8) -> Column:
    """Great-circle distance in miles from degrees."""
    p, q = F.radians(alat), F.radians(blat)
    u, v = F.sin((q - p) / 2), F.sin(F.radians(blon - alon) / 2)
    return F.asin(F.sqrt(u * u + F.cos(p) * F.cos(q) * v * v)) * (2 * radius)


def distance(ax, ay, bx, by, kind: str = "euclid") -> Column:
    return {"euclid": euclid, "manhattan": manhattan, "haversine": haversine}[kind](ax, ay, bx, by)


def fixed(x: Column, scale: int = 1_000_000) -> Column:
    """Fixed point: one correctly rounded double, then a whole number."""
    return F.floor(x * scale + 0.5).cast("long")


def travel_penalty(d: Column, d_max: float = DIAGONAL, max_rating: float = 5.0, mode: str = "linear", cap: float = 250.0) -> Column:
    """Distance scaled to the rating range, in fixed point (10**-6)."""
    if mode == "linear":
        return fixed(d / d_max * max_rating)
    if mode == "capped":
        return fixed(F.least(d, F.lit(cap)) / cap * max_rating)
    raise ValueError(mode)
