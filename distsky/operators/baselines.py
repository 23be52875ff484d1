"""Baselines: the definition in blocks; branch and bound, with and without a store; block-nested loops."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from distsky.functions import geometry
from distsky.functions.dominance import distance_dominates, signed
from distsky.functions.hull import Point, reduce_sites
from distsky.operators import general, merge
from distsky.operators.index_search import branch_and_bound, branch_and_bound_tiled
from distsky.sources.storage import cut

__all__ = ["block_nested", "branch_and_bound", "branch_and_bound_tiled", "exhaustive"]



def exhaustive(points: DataFrame, sites: list[Point], metric: str = "l2", prefs: dict[str, str] | None = None) -> DataFrame:
    """Every location against every other: the definition, quadratic by intent.  Rows at one location share its fate, so each
    location is written once; the rivals go round in blocks, so the disk grows with the locations and not with their square."""
    names = ["x", "y", *(prefs or {})]
    if metric == "haversine":
        rivals = points.select(*names).distinct()
        return points.alias("b").join(rivals.alias("a"), distance_dominates("a", "b", sites, metric, prefs), "left_anti")
    dims = [geometry.comparable(s, F.col("x"), F.col("y"), metric) for s in sites] + [signed(F.col(c), way) for c, way in (prefs or {}).items()]
    places = cut(points.select(*names).distinct().repartition(4 * points.sparkSession.sparkContext.defaultParallelism), "exhaustive")
    left = merge.meet_rounds(merge.with_dims(places, dims), len(dims), places.count()).select(*[F.col(c).alias(f"left_{c}") for c in names])
    return points.join(left, merge._all([F.col(c).eqNullSafe(F.col(f"left_{c}")) for c in names]), "left_semi")


def block_nested(points: DataFrame, sites: list[Point]) -> DataFrame:
    """Block-nested loops on the distance columns."""
    hull = reduce_sites(sites)
    rows = points.select("*", *[geometry.squared(s, F.col("x"), F.col("y")).alias(f"d{i}") for i, s in enumerate(hull)])
    return general.block_nested(rows, {f"d{i}": "min" for i in range(len(hull))}).select(*points.columns)
