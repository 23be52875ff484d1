"""Dominance as generated boolean columns."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column

from distsky.functions import geometry
from distsky.functions.hull import Point


def _and(some: list[Column]) -> Column:
    return reduce(lambda a, b: a & b, some)


def _or(some: list[Column]) -> Column:
    return reduce(lambda a, b: a | b, some)


def vector_dominates(a: list[Column], b: list[Column]) -> Column:
    return _and([u <= v for u, v in zip(a, b, strict=True)]) & _or([u < v for u, v in zip(a, b, strict=True)])


def signed(col: Column, way: str) -> Column:
    if way not in ("min", "max"):
        raise ValueError("a preference is min or max")
    return col if way == "min" else -col


def static_dominates(a: str, b: str, prefs: dict[str, str]) -> Column:
    """Row of alias ``a`` dominates row of alias ``b`` on static attributes."""
    from pyspark.sql import functions as F

    return vector_dominates(*[[signed(F.col(f"{side}.{c}"), way) for c, way in prefs.items()] for side in (a, b)])


def distance_dominates(a: str, b: str, sites: list[Point], metric: str = "l2", prefs: dict[str, str] | None = None) -> Column:
    """Row of alias ``a`` dominates row of alias ``b`` on distances (and attributes, if given)."""
    from pyspark.sql import functions as F

    dims = []
    for side in (a, b):
        x, y = F.col(f"{side}.x"), F.col(f"{side}.y")
        dims.append([geometry.comparable(s, x, y, metric) for s in sites] + [signed(F.col(f"{side}.{c}"), way) for c, way in (prefs or {}).items()])
    return vector_dominates(*dims)
