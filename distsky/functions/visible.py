"""Near chains, visible regions and region labels."""

from __future__ import annotations

from functools import reduce

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

from distsky.functions.geometry import _left_of, inside_hull
from distsky.functions.hull import Point


def facing(hull: list[Point], x: Column, y: Column) -> list[Column]:
    """For each edge (vertex to its successor): the point lies strictly outside of it."""
    return [~_left_of(a, b, x, y) for a, b in zip(hull, hull[1:] + hull[:1], strict=True)]


def sees(vertex: Point, hull: list[Point], x: Column, y: Column) -> Column:
    """The point sees a hull vertex: one of the two edges at the vertex faces it."""
    k, edges = hull.index(vertex), facing(hull, x, y)
    return edges[k - 1] | edges[k]


def near_chain(hull: list[Point], x: Column, y: Column) -> Column:
    """Coordinates of the hull vertices that the point sees, as one text key (empty inside the hull)."""
    edges = facing(hull, x, y)
    return F.concat_ws(";", *[F.when(edges[k - 1] | edges[k], F.lit(f"{v[0]},{v[1]}")) for k, v in enumerate(hull)])


def affected(old: list[Point], new: list[Point], x: Column, y: Column) -> Column:
    """Inside-flag or near chain differ between two hulls with area (the chain rule); a chain is told by the vertices that
    are seen, each a boolean."""
    edges = {id(h): facing(h, x, y) for h in (old, new)}

    def seen(v: Point, hull: list[Point]) -> Column:
        if v not in hull:
            return F.lit(False)
        k = hull.index(v)
        return edges[id(hull)][k - 1] | edges[id(hull)][k]

    was, now = inside_hull(old, x, y), inside_hull(new, x, y)
    changed = [seen(v, old) != seen(v, new) for v in sorted({*old, *new})]
    return (was != now) | (~was & ~now & reduce(lambda a, b: a | b, changed))


def _seen(hull: list[Point], x: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, dict[Point, np.ndarray]]:
    """(inside the closed hull, vertex -> seen from each place) of places as arrays."""
    faces = [(y - a[1]) * (b[0] - a[0]) - (x - a[0]) * (b[1] - a[1]) < 0 for a, b in zip(hull, hull[1:] + hull[:1], strict=True)]
    return ~np.any(faces, axis=0), {v: faces[k - 1] | faces[k] for k, v in enumerate(hull)}


def affected_rows(old: list[Point], new: list[Point], x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """:func:`affected` for rows that the driver holds already (a small answer)."""
    (was, before), (now, after) = _seen(old, x, y), _seen(new, x, y)
    never = np.zeros(len(x), bool)
    changed = [before.get(v, never) != after.get(v, never) for v in {*before, *after}]
    return (was != now) | (~was & ~now & np.any(changed, axis=0))


def sorted_ring(hull: list[Point]) -> list[Point]:
    """Start at the smallest vertex, so that equal vertex sets give equal keys."""
    k = hull.index(min(hull))
    return hull[k:] + hull[:k]


def region_label(old: list[Point], new: list[Point], moved: Point, to: Point, x: Column, y: Column) -> Column:
    """What a move of one hull vertex may do to a point: keep, ++, -, +, x (either) or untouched."""
    was, now = inside_hull(old, x, y), inside_hull(new, x, y)
    before = sees(moved, old, x, y) if moved in old else F.lit(False)
    after = sees(to, new, x, y) if to in new else F.lit(False)
    return (
        F.when(was & now, "keep").when(now, "++").when(was, "-").when(before & after, "x").when(before, "-").when(after, "+").otherwise("untouched")
    )
