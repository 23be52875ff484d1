"""Distance skylines in any dimension: locations are arrays, sites are vectors."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from distsky.operators import merge


def comparable(site: tuple[float, ...], loc: Column, metric: str = "l2") -> Column:
    other = F.array(*[F.lit(v) for v in site])
    if metric == "linf":
        return F.array_max(F.zip_with(loc, other, lambda a, b: F.abs(a - b)))
    part = (lambda a, b: (a - b) * (a - b)) if metric == "l2" else (lambda a, b: F.abs(a - b))
    zero = F.lit(0) if all(isinstance(v, int) for v in site) else F.lit(0.0)
    return F.aggregate(F.zip_with(loc, other, part), zero.cast("long") if all(isinstance(v, int) for v in site) else zero, lambda a, v: a + v)


def search(points: DataFrame, sites: list[tuple[float, ...]], loc: str = "loc", metric: str = "l2", mode: str = "auto") -> DataFrame:
    """No polygon steps: the definition through the merge kernel, on all sites."""
    return merge.nondominated(points, [comparable(s, F.col(loc), metric) for s in sites], mode, len(sites) if metric == "l2" else 0)
