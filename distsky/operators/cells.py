"""Cells and the cell graph: one polygon per location, certified tile by tile.

A location's cell is the window cut by the bisectors of other locations, nearest first.  It is final once the
next location is at least twice as far as the farthest corner, so a tile with a halo suffices; cells
whose halo was too small are built again with a wider one.  Neighbours share a border of positive length."""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from distsky.functions.geometry import Box
from distsky.functions.hull import Point
from distsky.sources.ship import ship
from distsky.sources.storage import cut
from distsky.sources.tiles import extent_of

_EPS = 1e-7
SCHEMA = "id long, x double, y double, corners array<struct<x:double,y:double>>, neighbours array<long>, xlo double, xhi double, ylo double, yhi double, final boolean"


def clip(corners: list[tuple[float, float, int]], a: float, b: float, c: float, tag: int) -> list[tuple[float, float, int]]:
    """The part of a polygon with a*x + b*y <= c.  A corner carries the tag of the edge that leaves it."""
    values = [a * x + b * y - c for x, y, _ in corners]
    if max(values) <= 0:
        return corners
    out: list[tuple[float, float, int]] = []
    n = len(corners)
    for i in range(n):
        (x, y, t), (u, v, _), p, q = corners[i], corners[(i + 1) % n], values[i], values[(i + 1) % n]
        if p <= 0:
            out.append((x, y, t))
        if (p < 0 < q) or (q < 0 < p):
            s = p / (p - q)
            out.append((x + s * (u - x), y + s * (v - y), tag if p < 0 else t))
        elif p == 0 and q > 0:
            out[-1] = (x, y, tag)
    return out


def cell_of(x: float, y: float, rivals: np.ndarray, ids: np.ndarray, window: Box, reach: float) -> tuple[list[tuple[float, float, int]], bool]:
    """(corners, final) of one location; ``rivals``: other locations, of which all within ``reach`` are known."""
    xlo, xhi, ylo, yhi = window
    corners = [(xlo, ylo, -1), (xhi, ylo, -1), (xhi, yhi, -1), (xlo, yhi, -1)]
    gap = np.hypot(rivals[:, 0] - x, rivals[:, 1] - y)
    order = np.argsort(gap, kind="stable")
    far = max(math.hypot(u - x, v - y) for u, v, _ in corners)
    for i in order.tolist():
        if gap[i] > 2 * far:
            break
        u, v = rivals[i].tolist()  # Python's own numbers are faster one by one
        cut = clip(corners, 2 * (u - x), 2 * (v - y), u * u + v * v - x * x - y * y, int(ids[i]))
        if cut is not corners:
            corners = cut
            far = max(math.hypot(p - x, q - y) for p, q, _ in corners)
    return corners, 2 * far <= reach


def _build(owners: pa.Table, others: pa.Table, window: Box, side: float, rings: int) -> list[dict]:
    ox, oy = (others.column(c).to_numpy().astype(float) for c in ("x", "y"))
    oid = others.column("id").to_numpy()
    out = []
    for i, x, y in zip(*(owners.column(c).to_pylist() for c in ("own_id", "own_x", "own_y")), strict=True):
        mine = oid != i
        cx, cy = math.floor(x / side), math.floor(y / side)
        # beyond the window there is no place, so a side of the halo that leaves it bounds nothing
        edges_ = ((cx - rings) * side, (cx + rings + 1) * side, (cy - rings) * side, (cy + rings + 1) * side)
        inside = (edges_[0] > window[0], edges_[1] < window[1], edges_[2] > window[2], edges_[3] < window[3])
        reach = min((gap for gap, known in zip((x - edges_[0], edges_[1] - x, y - edges_[2], edges_[3] - y), inside, strict=True) if known), default=math.inf)
        corners, final = cell_of(float(x), float(y), np.stack([ox[mine], oy[mine]], axis=1), oid[mine], window, math.inf if rings < 0 else reach)
        n = len(corners)
        near = sorted({t for k, (u, v, t) in enumerate(corners) if t >= 0 and math.hypot(corners[(k + 1) % n][0] - u, corners[(k + 1) % n][1] - v) > _EPS})
        xs, ys = [c[0] for c in corners], [c[1] for c in corners]
        out.append({"id": i, "x": float(x), "y": float(y), "corners": [{"x": u, "y": v} for u, v, _ in corners], "neighbours": near, "xlo": min(xs), "xhi": max(xs), "ylo": min(ys), "yhi": max(ys), "final": final or rings < 0})
    return out


def _worker(extent: Box, side: float, rings: int, schema: pa.Schema):
    def work(owners: pa.Table, others: pa.Table) -> pa.Table:
        return pa.Table.from_pylist(_build(owners, others, extent, side, rings), schema=schema)

    return work


def build(points: DataFrame, per_tile: int = 200, window: Box | None = None) -> DataFrame:
    """Cells of all locations: id (the smallest of the location's ids), corners, neighbours and bounding box.

    One row per location; a shuffle by tile with a halo ring copies each location to its neighbour tiles."""
    ship(points.sparkSession)
    places = points.groupBy("x", "y").agg(F.min("id").alias("id")).select(F.col("id").cast("long").alias("id"), F.col("x").cast("double").alias("x"), F.col("y").cast("double").alias("y"))
    extent = window or extent_of(places)
    extent = (extent[0] - 1, extent[1] + 1, extent[2] - 1, extent[3] + 1)
    width = max(extent[1] - extent[0], extent[3] - extent[2])
    count = places.count()
    grid = max(1, int(math.sqrt(count / per_tile)))
    side, todo, parts = width / grid, places, []
    rings = 1
    schema = pa.schema([("id", pa.int64()), ("x", pa.float64()), ("y", pa.float64()), ("corners", pa.list_(pa.struct([("x", pa.float64()), ("y", pa.float64())]))), ("neighbours", pa.list_(pa.int64())), *[(c, pa.float64()) for c in ("xlo", "xhi", "ylo", "yhi")], ("final", pa.bool_())])
    while True:  # rings double until a tile with its halo is everything
        last = rings > grid
        r = -1 if last else rings

        work = _worker(extent, side, r, schema)
        tile = lambda c, s=side: F.floor(F.col(c) / s)
        if last:
            owners, others = todo.withColumn("tx", F.lit(0)).withColumn("ty", F.lit(0)), places.withColumn("tx", F.lit(0)).withColumn("ty", F.lit(0))
        else:
            span = lambda c: F.explode(F.sequence(tile(c) - rings, tile(c) + rings))
            owners = todo.withColumn("tx", tile("x")).withColumn("ty", tile("y"))
            others = places.withColumn("tx", span("x")).withColumn("ty", span("y")).join(owners.select("tx", "ty").distinct(), ["tx", "ty"], "left_semi")
        owners = owners.select(*[F.col(c).alias(f"own_{c}") for c in ("id", "x", "y", "tx", "ty")])  # names of its own beside its copy
        made = owners.groupBy("own_tx", "own_ty").cogroup(others.groupBy("tx", "ty")).applyInArrow(work, SCHEMA).where("id is not null")
        made = cut(made, "cells")
        parts.append(made.where("final"))
        todo = made.where("not final").select("id", "x", "y")
        if last or todo.isEmpty():
            break
        rings *= 2
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out.drop("final")


_STORES: dict[tuple, DataFrame] = {}


def store_of(points: DataFrame, name: tuple) -> DataFrame:
    """The cell store of a table under a name (such as folder and view), built at its first use by an application."""
    key = (points.sparkSession.sparkContext.applicationId, *name)
    if key not in _STORES:
        _STORES[key] = cut(build(points), "cell-store")
    return _STORES[key]


def rows_near(points: DataFrame, cells: DataFrame, box: Box) -> DataFrame:
    """Rows of ``points`` at locations whose cells reach into the box: the cell store in the place of an index."""
    near = cells.where(meets_box(box)).select(F.col("x").alias("cell_x"), F.col("y").alias("cell_y"))
    return points.join(near, (F.col("x") == F.col("cell_x")) & (F.col("y") == F.col("cell_y")), "left_semi")


def edges(cells: DataFrame) -> DataFrame:
    """(src, dst), each edge in both directions."""
    one = cells.select(F.col("id").alias("src"), F.explode("neighbours").alias("dst"))
    return one.unionByName(one.select(F.col("dst").alias("src"), F.col("src").alias("dst"))).distinct()


def meets_box(box: Box) -> Column:
    """A cell's bounding box meets the box (pushable), as the first of two tests."""
    return (F.col("xhi") >= box[0]) & (F.col("xlo") <= box[1]) & (F.col("yhi") >= box[2]) & (F.col("ylo") <= box[3])


def cell_meets_hull(hull: list[Point]) -> Column:
    """The open cell meets the hull, strictly: two convex polygons have common area if no line along an edge of one of them
    has the other on its far side.  A whole batch of cells is tested at once, corner arrays padded to one length."""
    from pyspark.sql.functions import pandas_udf

    ring = np.array(hull, float)

    @pandas_udf("boolean")
    def test(corners):  # noqa: ANN001, ANN202 - a pandas series of corner arrays
        import pandas as pd

        return pd.Series(cells_meet_hull([[(c["x"], c["y"]) for c in cell] for cell in corners], ring), dtype="boolean")

    if len(hull) < 3:
        return F.lit(False)
    return test(F.col("corners"))


def cells_meet_hull(cells: list[list[tuple[float, float]]], ring: np.ndarray) -> np.ndarray:
    """Which convex cells (counter-clockwise corners) have common area with the convex ring."""
    if not cells:
        return np.zeros(0, bool)
    longest = max(map(len, cells))
    # the last corner is repeated, which adds edges without length
    pad = np.array([list(c) + [c[-1]] * (longest - len(c)) for c in cells], float)
    ahead = np.roll(pad, -1, axis=1)
    apart = np.zeros(len(cells), bool)
    ux, uy = ahead[..., 0] - pad[..., 0], ahead[..., 1] - pad[..., 1]
    size = np.hypot(ux, uy)
    far = np.full(pad.shape[:2], -np.inf)
    for px, py in ring:  # how far inside of each edge's line the ring reaches
        far = np.maximum(far, ux * (py - pad[..., 1]) - uy * (px - pad[..., 0]))
    apart |= ((far <= _EPS * (1 + size)) & (size > _EPS)).any(axis=1)
    for (ax, ay), (bx, by) in zip(ring, np.roll(ring, -1, axis=0), strict=True):
        reach = ((bx - ax) * (pad[..., 1] - ay) - (by - ay) * (pad[..., 0] - ax)).max(axis=1)
        apart |= reach <= _EPS * (1 + np.hypot(bx - ax, by - ay))
    return ~apart
