"""Cell-graph search: candidates are the locations whose cells meet the search box.

``expand="box"``: the fixed point of walking the graph inside the box is the set of all cells that meet it,
so no walk is made.  ``expand="near_result"`` walks round by round and goes on only from results and their
neighbours; it is the published rule, kept for comparison, and its recall is a measure, not a promise."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from distsky.functions import geometry
from distsky.functions.hull import Point, reduce_sites, site_list
from distsky.operators import cells as cell_ops
from distsky.operators import merge, seeds
from distsky.operators.index_search import search as box_search
from distsky.sources.storage import cut


def search(points: DataFrame, cells: DataFrame, sites: list[Point] | DataFrame, expand: str = "box", admission: str = "point_or_cell", metrics: dict | None = None, log: dict | None = None, narrow=None) -> DataFrame:  # noqa: ANN001
    """The distance skyline through the cell store; duplicates of a location all stay.  Cells whose bounding box meets the
    search box are read by a range on stored columns."""
    hull = reduce_sites(site_list(sites))
    box, places_known = seeds.box_and_rows(cells, hull)
    if box is None:
        return points
    x, y = F.col("x"), F.col("y")
    admitted = cells.where(geometry.in_box(box, x, y) if admission == "point" else cell_ops.meets_box(box))
    if expand == "near_result":
        admitted = _walk(admitted, hull, metrics if metrics is not None else {})
    # interior rows and rows whose cell meets the hull are answers as they stand; they are only rivals of the others
    sure = geometry.inside_hull(hull, x, y) | cell_ops.cell_meets_hull(hull)
    dims = [geometry.squared(s, x, y) for s in hull]
    places = admitted.select("id", "x", "y", sure.alias("certain"))
    rest = merge.nondominated(places, dims, "auto", len(hull), sure=F.col("certain"), log=log, rows_hint=places_known)
    found = rest.select(F.col("x").alias("fx"), F.col("y").alias("fy"))
    rows = narrow(box).select(*points.columns) if narrow else points
    return rows.where(geometry.in_box(box, x, y)).join(found, (x == F.col("fx")) & (y == F.col("fy")), "left_semi")


def start(points: DataFrame, cells: DataFrame, site: Point, how: str = "index", seed: int = 7, metrics: dict | None = None) -> int:
    """The location nearest a site: by one aggregate, or by a greedy walk from a random cell (a job for each step)."""
    if how == "index":
        return seeds.nearest(cells, [site]).first().id
    ids = [r.id for r in cells.select("id").orderBy(F.xxhash64("id", F.lit(seed))).limit(1).collect()]
    at, steps = ids[0], 0
    d2 = geometry.squared(site, F.col("x"), F.col("y"))
    while True:
        here = cells.where(F.col("id") == at).select("id", F.explode("neighbours").alias("n"), d2.alias("own"))
        best = here.join(cells.select(F.col("id").alias("n"), d2.alias("d")), "n").where("d < own").orderBy("d", "n").limit(1).collect()
        if not best:
            break
        at, steps = best[0].n, steps + 1
    if metrics is not None:
        metrics["walk_steps"] = steps
    return at


def _walk(admitted: DataFrame, hull: list[Point], metrics: dict) -> DataFrame:
    """Frontier rounds over the admitted cells until no new one is met.  A round joins the frontier's neighbours, asks which
    visited locations are results so far, and goes on from those; visited locations stay in the shared folder."""
    store = cut(admitted, "admitted")
    total = geometry.sumdist(hull, F.col("x"), F.col("y"))
    visited = cut(store.orderBy(total, "id").limit(1), "visited")
    rounds, before, now = 0, 0, visited.count()
    while now != before:
        before, rounds = now, rounds + 1
        results = box_search(visited.select("id", "x", "y"), hull, use_box=False, mode="tree").select("id")
        near = visited.join(results, "id", "left_semi").select(F.explode("neighbours").alias("id")).distinct()
        fresh = store.join(near, "id", "left_semi").join(visited.select("id"), "id", "left_anti")
        visited = cut(visited.unionByName(fresh), "visited")
        now = visited.count()
    metrics.update(rounds=rounds, visited=now)
    return visited


def recall(found: DataFrame, truth: DataFrame) -> float:
    """Share of the true locations that a rule found (C11)."""
    want = truth.select("x", "y").distinct()
    n = want.count()
    return 1.0 if not n else want.join(found.select("x", "y").distinct(), ["x", "y"], "left_semi").count() / n
