"""Metrics as column expressions.

A metric orders pairs by an integer ``key`` (exact in any engine); ``length`` turns a key into a distance and
``bound`` a radius into the largest key that may lie within it, rounded outwards so that no object on
the rim is lost.
"""

from __future__ import annotations

from dataclasses import dataclass
from collections.abc import Callable

from pyspark.sql import Column
from pyspark.sql import functions as F

EARTH_M = 6_371_000.0


def _outwards(v: Column) -> Column:
    """The largest integer that may lie within v, given v's rounding error."""
    return F.floor(v * (1 + 1e-9)).cast("long")


def _gap(v: Column, lo: Column, hi: Column) -> Column:
    return F.greatest(lo - v, v - hi, F.lit(0))


@dataclass(frozen=True)
class Metric:
    name: str
    combine: Callable[[Column, Column], Column]
    length: Callable[[Column], Column]
    bound: Callable[[Column], Column]

    def key(self, ax: Column, ay: Column, bx: Column, by: Column) -> Column:
        return self.combine(F.abs(ax - bx), F.abs(ay - by))

    def rectangle(self, x: Column, y: Column, x0: Column, y0: Column, x1: Column, y1: Column) -> Column:
        """The least key from a point to a rectangle."""
        return self.combine(_gap(x, x0, x1), _gap(y, y0, y1))

    def farthest(self, x: Column, y: Column, x0: Column, y0: Column, x1: Column, y1: Column) -> Column:
        """The largest key from a point to a rectangle."""
        return self.combine(F.greatest(F.abs(x - x0), F.abs(x - x1)), F.greatest(F.abs(y - y0), F.abs(y - y1)))


L2 = Metric("l2", lambda dx, dy: dx * dx + dy * dy, lambda k: F.sqrt(k.cast("double")), lambda r: _outwards(r * r))
L1 = Metric("l1", lambda dx, dy: dx + dy, lambda k: k.cast("double"), _outwards)
LINF = Metric("linf", lambda dx, dy: F.greatest(dx, dy), lambda k: k.cast("double"), _outwards)
METRICS = {m.name: m for m in (L2, L1, LINF)}


def get(name: str) -> Metric:
    """A metric of the plane. Great-circle and vector distances are functions below: no square grid covers them, so they drive no monitor."""
    if name not in METRICS:
        raise ValueError(f"no metric {name!r} of the plane: one of {sorted(METRICS)}")
    return METRICS[name]


def haversine(lat0: Column, lon0: Column, lat1: Column, lon1: Column) -> Column:
    """Great-circle metres between two points in degrees."""
    a = F.pow(F.sin(F.radians(lat1 - lat0) / 2), 2) + F.cos(F.radians(lat0)) * F.cos(F.radians(lat1)) * F.pow(F.sin(F.radians(lon1 - lon0) / 2), 2)
    return F.lit(2 * EARTH_M) * F.asin(F.sqrt(F.least(a, F.lit(1.0))))


def vector_l2(a: Column, b: Column) -> Column:
    """Squared distance of two float vectors, summed in order as doubles."""
    return F.aggregate(F.zip_with(a, b, lambda x, y: (x.cast("double") - y.cast("double")) * (x.cast("double") - y.cast("double"))), F.lit(0.0), lambda s, v: s + v)
