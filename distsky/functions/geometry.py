"""Distances, regions and boxes as Catalyst expressions."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from distsky.functions.hull import Point

Box = tuple[float, float, float, float]  # xlo, xhi, ylo, yhi
#: sites up to this number are inlined into the plan; more go through arrays
INLINE_SITES = 64


def _num(v: float) -> Column:
    return F.lit(v)


def squared(site: Point, x: Column, y: Column) -> Column:
    """Squared Euclidean distance; exact for bigint coordinates below 2^30."""
    dx, dy = x - _num(site[0]), y - _num(site[1])
    return dx * dx + dy * dy


def comparable(site: Point, x: Column, y: Column, metric: str = "l2") -> Column:
    """A number that orders points as their distance to the site does (squared for l2)."""
    dx, dy = x - _num(site[0]), y - _num(site[1])
    if metric == "l2":
        return dx * dx + dy * dy
    if metric == "l1":
        return F.abs(dx) + F.abs(dy)
    if metric == "linf":
        return F.greatest(F.abs(dx), F.abs(dy))
    if metric == "haversine":  # x is longitude, y latitude, in degrees; the haversine itself is monotone
        a, b = F.radians(y), F.radians(F.lit(float(site[1])))
        return F.pow(F.sin((a - b) / 2), 2) + F.cos(a) * F.cos(b) * F.pow(F.sin(F.radians(dx) / 2), 2)
    raise ValueError(f"unknown metric {metric}")


def distance(site: Point, x: Column, y: Column, metric: str = "l2") -> Column:
    value = comparable(site, x, y, metric)
    if metric == "l2":
        return F.sqrt(value)
    return F.asin(F.sqrt(value)) * (2 * 6371.0) if metric == "haversine" else value.cast("double")


def dist_array(sites: list[Point], x: Column, y: Column, metric: str = "l2") -> Column:
    """All comparable distances as an array; many sites are walked as an array literal, which keeps the plan small."""
    if len(sites) <= INLINE_SITES or metric != "l2":
        return F.array(*[comparable(s, x, y, metric) for s in sites])
    listed = F.array(*[F.struct(_num(s[0]).alias("qx"), _num(s[1]).alias("qy")) for s in sites])
    return F.transform(listed, lambda q: (x - q.qx) * (x - q.qx) + (y - q.qy) * (y - q.qy))


def with_distances(points: DataFrame, sites: list[Point], metric: str = "l2", name: str = "dist") -> DataFrame:
    return points.withColumn(name, dist_array(sites, F.col("x"), F.col("y"), metric))


def sumdist(sites: list[Point], x: Column, y: Column, metric: str = "l2") -> Column:
    """Sum of distances to the sites: the search order."""
    return reduce(lambda a, b: a + b, [distance(s, x, y, metric) for s in sites])


def sumdist_box(sites: list[Point], xlo: Column, xhi: Column, ylo: Column, yhi: Column) -> Column:
    """Least sum of distances that a point of a rectangle may have (each distance clamped to the rectangle)."""
    total = F.lit(0.0)
    for s in sites:
        dx = F.greatest(xlo - _num(s[0]), _num(s[0]) - xhi, F.lit(0))
        dy = F.greatest(ylo - _num(s[1]), _num(s[1]) - yhi, F.lit(0))
        total = total + F.sqrt((dx * dx + dy * dy).cast("double"))
    return total


def reach_box(sites: list[Point], x: Column, y: Column, metric: str = "l2") -> list[Column]:
    """xlo, xhi, ylo, yhi of the union of a point's discs about the sites."""
    r = [distance(s, x, y, metric) for s in sites]

    def ends(pick, axis: int, sign: int) -> Column:
        some = [_num(float(s[axis])) + sign * d for s, d in zip(sites, r, strict=True)]
        return some[0] if len(some) == 1 else pick(*some)

    return [ends(F.least, 0, -1), ends(F.greatest, 0, 1), ends(F.least, 1, -1), ends(F.greatest, 1, 1)]


def dominator_box(sites: list[Point], x: Column, y: Column) -> list[Column]:
    """The intersection of a point's disc boxes: whatever dominates it lies in there."""
    r = [distance(s, x, y) for s in sites]

    def ends(pick, axis: int, sign: int) -> Column:
        some = [_num(float(s[axis])) + sign * d for s, d in zip(sites, r, strict=True)]
        return some[0] if len(some) == 1 else pick(*some)

    return [ends(F.greatest, 0, -1), ends(F.least, 0, 1), ends(F.greatest, 1, -1), ends(F.least, 1, 1)]


def inside_hull(hull: list[Point], x: Column, y: Column) -> Column:
    """In the closed hull; exact for integers.  One site or a segment are the point or the segment itself."""
    if len(hull) == 1:
        return (x == _num(hull[0][0])) & (y == _num(hull[0][1]))
    if len(hull) == 2:
        (ax, ay), (bx, by) = hull
        on_line = (x - _num(ax)) * _num(by - ay) == (y - _num(ay)) * _num(bx - ax)
        return on_line & x.between(_num(min(ax, bx)), _num(max(ax, bx))) & y.between(_num(min(ay, by)), _num(max(ay, by)))
    if len(hull) > INLINE_SITES:
        return _inside_many(hull, x, y)
    return reduce(lambda a, b: a & b, [_left_of(a, b, x, y) for a, b in zip(hull, hull[1:] + hull[:1], strict=True)])


def _left_of(a: Point, b: Point, x: Column, y: Column, strict: bool = False) -> Column:
    side = (y - _num(a[1])) * _num(b[0] - a[0]) - (x - _num(a[0])) * _num(b[1] - a[1])
    return side > 0 if strict else side >= 0


def _inside_many(hull: list[Point], x: Column, y: Column) -> Column:
    edges = F.array(*[F.struct(_num(a[0]).alias("ax"), _num(a[1]).alias("ay"), _num(b[0] - a[0]).alias("ux"), _num(b[1] - a[1]).alias("uy")) for a, b in zip(hull, hull[1:] + hull[:1], strict=True)])
    return F.forall(edges, lambda e: (y - e.ay) * e.ux - (x - e.ax) * e.uy >= 0)


def in_dominator_region(point: Point, sites: list[Point], x: Column, y: Column) -> Column:
    """(x, y) lies in every closed disc of ``point``."""
    return reduce(lambda a, b: a & b, [squared(s, x, y) <= _num((point[0] - s[0]) ** 2 + (point[1] - s[1]) ** 2) for s in sites])


def in_dominance_region(point: Point, sites: list[Point], x: Column, y: Column) -> Column:
    """(x, y) lies outside every open disc of ``point``."""
    return reduce(lambda a, b: a & b, [squared(s, x, y) >= _num((point[0] - s[0]) ** 2 + (point[1] - s[1]) ** 2) for s in sites])


def same_side(p: tuple[Column, Column], r: tuple[Column, Column], sites: list[Point]) -> Column:
    """Rival ``r`` is nowhere farther and somewhere nearer than ``p``, told by the bisector of the two alone."""
    ux, uy = p[0] - r[0], p[1] - r[1]
    level = p[0] * p[0] + p[1] * p[1] - r[0] * r[0] - r[1] * r[1]
    gain = [level - 2 * (ux * _num(s[0]) + uy * _num(s[1])) for s in sites]
    return reduce(lambda a, b: a & b, [g >= 0 for g in gain]) & reduce(lambda a, b: a | b, [g > 0 for g in gain])


def padded(box: Box) -> Box:
    """A box moved outward by a billionth of its extent, so that rounding never drops a result."""
    pad = 1e-9 * (1 + abs(box[0]) + abs(box[1]) + abs(box[2]) + abs(box[3]))
    return (box[0] - pad, box[1] + pad, box[2] - pad, box[3] + pad)


def in_box(box: Box, x: Column, y: Column) -> Column:
    return x.between(_num(box[0]), _num(box[1])) & y.between(_num(box[2]), _num(box[3]))
