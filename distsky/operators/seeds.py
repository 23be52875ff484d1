"""Rows that need no comparison, search boxes and aggregate neighbours."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from distsky.functions import geometry
from distsky.functions.geometry import Box
from distsky.functions.hull import Point



def nearest(points: DataFrame, sites: list[Point], metric: str = "l2") -> DataFrame:
    """For each site its nearest point, ties by the sum of distances and then the id: never dominated.  One
    aggregate with map-side combine."""
    x, y = F.col("x"), F.col("y")
    total = geometry.sumdist(sites, x, y, metric)
    picks = [F.min(F.struct(geometry.comparable(s, x, y, metric).alias("near"), total.alias("total"), F.col("id"), x, y)).alias(f"s{i}") for i, s in enumerate(sites)]
    one = points.agg(*picks)
    rows = F.explode(F.array(*[F.struct(F.lit(s[0]).alias("qx"), F.lit(s[1]).alias("qy"), F.col(f"s{i}.id").alias("id"), F.col(f"s{i}.x").alias("x"), F.col(f"s{i}.y").alias("y")) for i, s in enumerate(sites)]))
    return one.select(rows.alias("r")).select("r.*").where("id is not null")


def search_box(points: DataFrame, sites: list[Point], metric: str = "l2", union: bool = False) -> Box | None:
    """Intersection of all reach boxes (each of which holds the whole answer), or with ``union`` the box of their union
    (mixed form).  One aggregate, one row to the driver."""
    return box_and_rows(points, sites, metric, union)[0]


def box_and_rows(points: DataFrame, sites: list[Point], metric: str = "l2", union: bool = False) -> tuple[Box | None, int]:
    """The search box, and the number of rows that gave it."""
    reach = geometry.reach_box(sites, F.col("x"), F.col("y"), metric)
    lo, hi = (F.min, F.max) if union else (F.max, F.min)
    row = points.agg(lo(reach[0]).alias("xlo"), hi(reach[1]).alias("xhi"), lo(reach[2]).alias("ylo"), hi(reach[3]).alias("yhi"), F.count(F.lit(1)).alias("rows")).first()
    return (None if row.xlo is None else geometry.padded((row.xlo, row.xhi, row.ylo, row.yhi))), row.rows


def definite(points: DataFrame, hull: list[Point], cells: DataFrame | None = None) -> DataFrame:
    """Results told without comparing points: inside the hull, nearest to a hull site, or (with cells) own cell meets the hull."""
    inside = points.where(geometry.inside_hull(hull, F.col("x"), F.col("y")))
    near = points.join(F.broadcast(nearest(points, hull).select("id").distinct()), "id", "left_semi")  # one id for each hull site
    out = inside.unionByName(near)
    if cells is not None:
        from distsky.operators.cells import cell_meets_hull

        out = out.unionByName(points.join(cells.where(cell_meets_hull(hull)).select("id"), "id", "left_semi"))
    return out.dropDuplicates(["id", "x", "y"])


def aggregate_nn(points: DataFrame, sites: list[Point], agg: str = "sum", k: int = 1) -> DataFrame:
    """The ``k`` points with the least sum (or largest) distance to all sites."""
    x, y = F.col("x"), F.col("y")
    parts = [geometry.distance(s, x, y) for s in sites]
    score = geometry.sumdist(sites, x, y) if agg == "sum" else (F.greatest(*parts) if len(parts) > 1 else parts[0])
    return points.withColumn("score", score).orderBy("score", "id").limit(k)
