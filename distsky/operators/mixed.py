"""Mixed skylines on static attributes and distances."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from distsky.functions import geometry
from distsky.functions.dominance import signed
from distsky.functions.hull import Point, reduce_sites
from distsky.operators import general, merge, seeds


def _dims(hull: list[Point], attrs: dict[str, str]) -> list[Column]:
    return [geometry.squared(s, F.col("x"), F.col("y")) for s in hull] + [signed(F.col(c), way) for c, way in attrs.items()]


def best_at_location(points: DataFrame, attrs: dict[str, str]) -> DataFrame:
    """Of the rows at one location, those whose attributes no other row there dominates."""
    if len(attrs) == 1:
        (c, way), = attrs.items()
        return points.withColumn("mx_best", F.min(signed(F.col(c), way)).over(Window.partitionBy("x", "y"))).where(signed(F.col(c), way) == F.col("mx_best")).drop("mx_best")
    rivals = points.select("x", "y", *[F.col(c).alias(f"mx_{c}") for c in attrs]).distinct()
    a, b = ([signed(F.col(f"{p}{c}"), way) for c, way in attrs.items()] for p in ("mx_", ""))
    rivals = rivals.withColumnsRenamed({"x": "mx_x", "y": "mx_y"})
    return points.join(rivals, (F.col("x") == F.col("mx_x")) & (F.col("y") == F.col("mx_y")) & merge._beaten(list(a), list(b)), "left_anti")


def static_skyline(points: DataFrame, attrs: dict[str, str]) -> DataFrame:
    """S(A), which depends on no query: computed once for a table version and cached by the caller."""
    return general.skyline(points, attrs, "window" if len(attrs) == 2 else "dnc")


def search(points: DataFrame, sites: list[Point], attrs: dict[str, str], static: DataFrame | None = None, mode: str = "auto", narrow=None) -> DataFrame:  # noqa: ANN001
    """Rows no other row dominates on the distances and the attributes together.

    Whatever lies outside all discs of all of S(A) is out, so the scan takes the box of the *union* of their reach
    boxes (through ``narrow(box)``, if given: a tiled store, a cell store or ranges on raw columns); per location only the
    best attributes stay; then interior rows are answers as they stand and only rivals of the others in the merge."""
    hull = reduce_sites(sites)
    x, y = F.col("x"), F.col("y")
    box = seeds.search_box(static_skyline(points, attrs) if static is None else static, hull, union=True)
    inside = (narrow(box).select(*points.columns) if narrow and box else points)
    rows = best_at_location(inside.where(geometry.in_box(box, x, y)) if box else inside, attrs)
    return merge.nondominated(rows, _dims(hull, attrs), mode, len(hull), sure=geometry.inside_hull(hull, x, y))
