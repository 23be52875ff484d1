"""Convex hulls of sites: the driver sees hull vertices only."""

from __future__ import annotations

import math
from collections.abc import Iterator
from functools import cmp_to_key

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from distsky.sources.ship import ship

Point = tuple[float, ...]


def cross(o: Point, a: Point, b: Point) -> float:
    return (a[0] - o[0]) * (b[1] - o[1]) - (a[1] - o[1]) * (b[0] - o[0])


def convex_hull(sites: list[Point]) -> list[Point]:
    """Counter-clockwise vertices without points on edges, by monotone chains.  One site or a line give one or two."""
    order = sorted(set(sites))
    if len(order) < 3:
        return order
    halves = []
    for run in (order, order[::-1]):
        chain: list[Point] = []
        for p in run:
            while len(chain) > 1 and cross(chain[-2], chain[-1], p) <= 0:
                chain.pop()
            chain.append(p)
        halves.append(chain[:-1])
    return halves[0] + halves[1]


def sweep_hull(sites: list[Point]) -> list[Point]:
    """The same by an angular sweep about the lowest site."""
    rest = set(sites)
    if len(rest) < 3:
        return sorted(rest)
    low = min(rest, key=lambda p: (p[1], p[0]))
    rest.remove(low)

    def turn(a: Point, b: Point) -> int:
        c = cross(low, a, b)
        if c:
            return -1 if c > 0 else 1
        return -1 if math.dist(low, a) < math.dist(low, b) else 1

    out = [low]
    for p in sorted(rest, key=cmp_to_key(turn)):
        while len(out) > 1 and cross(out[-2], out[-1], p) <= 0:
            out.pop()
        out.append(p)
    while len(out) > 2 and cross(out[-2], out[-1], out[0]) <= 0:
        out.pop()
    k = out.index(min(out))
    return out[k:] + out[:k]


def site_list(sites: DataFrame | list[Point]) -> list[Point]:
    """Sites as a list; a DataFrame is reduced to hull vertices in its tasks before anything reaches the driver."""
    if isinstance(sites, list):
        return sites
    return distributed_hull(sites)


def _local_hulls(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    kept: list[Point] = []
    for batch in batches:
        x, y = (batch.column(c).to_numpy(zero_copy_only=False) for c in ("x", "y"))
        kept = convex_hull(kept + list(zip(x.tolist(), y.tolist(), strict=True)))
    if kept:
        yield pa.RecordBatch.from_arrays([pa.array([p[i] for p in kept]) for i in (0, 1)], names=["x", "y"])


def distributed_hull(sites: DataFrame, x: str = "x", y: str = "y") -> list[Point]:
    """Hull of a DataFrame of sites: a hull in each partition, merged on the driver (partitions x vertices rows)."""
    ship(sites.sparkSession)
    two = sites.select(sites[x].alias("x"), sites[y].alias("y")).dropna()
    return convex_hull([(r.x, r.y) for r in two.mapInArrow(_local_hulls, two.schema).collect()])


def extreme_points(sites: list[Point]) -> list[Point]:
    """Three-dimensional sites that some direction ranks first.  The test is one-sided: a site is dropped only
    if it lies inside a simplex of four others, so what remains is a valid, maybe larger, site set."""
    order = sorted(set(sites))
    if len(order) < 5:
        return order
    a = np.array(order, float)
    directions = np.array([(i, j, k) for i in range(-2, 3) for j in range(-2, 3) for k in range(-2, 3) if (i, j, k) != (0, 0, 0)], float)
    corners = a[sorted({int(i) for i in (a @ directions.T).argmax(axis=0)})]
    keep = np.ones(len(a), bool)
    for i in range(len(corners)):
        for j in range(i + 1, len(corners)):
            for k in range(j + 1, len(corners)):
                for m in range(k + 1, len(corners)):
                    base = np.stack([corners[j] - corners[i], corners[k] - corners[i], corners[m] - corners[i]], axis=1)
                    if abs(np.linalg.det(base)) < 1e-9:
                        continue
                    w = np.linalg.solve(base, (a - corners[i]).T)
                    keep &= ~((w > 1e-9).all(axis=0) & (w.sum(axis=0) < 1 - 1e-9))
    return [p for p, k in zip(order, keep, strict=True) if k]


def reduce_sites(sites: list[Point] | DataFrame, metric: str = "l2") -> list[Point]:
    """The sites that matter: hull vertices in the Euclidean plane, a superset of the extreme ones in space, all otherwise."""
    listed = site_list(sites) if metric == "l2" else ([tuple(r) for r in sites.distinct().collect()] if isinstance(sites, DataFrame) else sites)
    if metric != "l2" or len(listed[0]) > 3:
        return sorted(set(listed))
    return convex_hull(listed) if len(listed[0]) == 2 else extreme_points(listed)
