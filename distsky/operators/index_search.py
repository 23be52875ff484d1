"""Box-pruned index search and its variants and the branch-and-bound baseline on distances (B2).

:func:`search` is the set form over any table: sites are reduced to hull vertices, one aggregate gives the search box,
the box is pushed into the scan, interior rows are answers as they stand, the rest meets in the merge kernel.

:func:`waves` is the best-first form over a tiled store, whose two-level summary takes the place of index nodes: rectangles
are taken by their least sum of distances; those outside the box or dominated by a result are dropped when they are put
on the list and again when their wave comes, and never opened.  Only the rows of the tiles of one wave and the
results so far meet; no tile is read twice.  With the switches of the baseline (all sites, no box, no
interior rule) the same walk is branch and bound."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from distsky.functions import geometry
from distsky.functions.geometry import Box
from distsky.functions.hull import Point, reduce_sites, site_list
from distsky.operators import merge, seeds
from distsky.sources.storage import cut
from distsky.sources.tiles import Tiling

Key = str | Callable[[list[Column]], Column]
#: results that rectangles are tested against, the nearest ones first: as literals of a plan, and on the driver
PIVOTS, RIVALS = 48, 2_000


def order_key(sites: list[Point], hull: list[Point], key: Key, metric: str = "l2") -> Column:
    """The search order: sum over hull sites, over all sites, or a caller's monotone function of the distances."""
    x, y = F.col("x"), F.col("y")
    if key == "hull":
        return geometry.sumdist(hull, x, y, metric)
    if key == "all_sites":
        return geometry.sumdist(sites, x, y, metric)
    return key([geometry.distance(s, x, y, metric) for s in hull])


def search(
    points: DataFrame, sites: list[Point] | DataFrame, *, metric: str = "l2", key: Key = "hull", reduce: bool = True, use_box: bool = True, interior: bool = True,
    cells: DataFrame | None = None, cell_rule: str = "auto", mode: str = "auto", tile_side: float | None = None, box: Box | None = None,
    narrow: Callable[[Box], DataFrame] | None = None, log: dict | None = None,
) -> DataFrame:
    """The distance skyline of ``points`` (id, x, y, ...).  Options switch single steps off for comparisons.

    ``narrow``: gives the table cut to a box in a way that its scan can prune (see ``io.points_in``).  ``cells`` with
    ``cell_rule`` "auto", "always" or "never": rows whose cell meets the hull are answers without a check, asked where that
    is cheaper than the checks it saves.  ``log`` receives the counters of the merge."""
    listed = site_list(sites)
    hull = reduce_sites(listed, metric) if reduce else sorted(set(listed))
    x, y = F.col("x"), F.col("y")
    planar = metric == "l2" and reduce
    columns, rows_hint = points.columns, None
    if use_box and metric != "haversine":
        if box is None:
            box, rows_hint = seeds.box_and_rows(points, hull, metric)
        if box is None:
            return points
        points = (narrow(box).select(*columns) if narrow else points).where(geometry.in_box(box, x, y))
    dims = [geometry.comparable(s, x, y, metric) for s in hull]
    sure = geometry.inside_hull(hull, x, y) if interior and planar else None
    if cells is not None and sure is not None and _cells_pay(points, sure, hull, cell_rule):
        from distsky.operators.cells import cell_meets_hull

        known = cells.where(cell_meets_hull(hull)).select(x.alias("known_x"), y.alias("known_y"))  # one row for each place
        points = points.join(known, (x == F.col("known_x")) & (y == F.col("known_y")), "left")
        sure = sure | F.col("known_x").isNotNull()
    order = None if key == "hull" and metric == "l2" else order_key(listed, hull, key, metric)  # the kernel's own order is the hull key
    return merge.nondominated(points, dims, mode, len(hull) if metric == "l2" else 0, _tiles(hull, points, tile_side, box, metric), sure, order, log, rows_hint).select(*columns)


def _cells_pay(points: DataFrame, sure: Column, hull: list[Point], rule: str) -> bool:
    """Whether asking a cell (its some six corners and the hull's) costs less than checking a row against the results:
    of these at least the interior rows are known."""
    if rule in ("always", "never"):
        return rule == "always"
    return points.where(sure).count() * len(hull) > 6 + len(hull)


def _tiles(hull: list[Point], points: DataFrame, side: float | None, box: Box | None, metric: str) -> tuple[list[Column], float] | None:
    """Dominator boxes and a tile's side: the one given, or a fiftieth of the search box."""
    if metric != "l2" or (side is None and box is None):
        return None
    return geometry.dominator_box(hull, F.col("x"), F.col("y")), side or max(1.0, max(box[1] - box[0], box[3] - box[2]) / 50)


def branch_and_bound(points: DataFrame, sites: list[Point] | DataFrame, log: dict | None = None) -> DataFrame:
    """The external baseline without a store: all sites, key over all sites, no search box, no interior shortcut."""
    return search(points, sites, key="all_sites", reduce=False, use_box=False, interior=False, log=log)


def top_ranked(points: DataFrame, sites: list[Point], rank: Column, k: int) -> DataFrame:
    """The first ``k`` results in the order of a monotone preference (ties by id)."""
    return search(points, sites).withColumn("rank_key", rank).orderBy("rank_key", "id").limit(k)


def _dominated_rectangle(hull: list[Point], pivots: list[Point]) -> Column:
    """Some pivot is nowhere farther and somewhere nearer than every point of the rectangle may be.  Pivots are an array
    literal that is walked, so the plan's code stays small whatever their number."""
    gaps = []
    for s in hull:
        dx = F.greatest(F.col("xlo") - s[0], s[0] - F.col("xhi"), F.lit(0))
        dy = F.greatest(F.col("ylo") - s[1], s[1] - F.col("yhi"), F.lit(0))
        gaps.append((dx * dx + dy * dy).cast("double"))
    least = F.array(*gaps)
    own = F.array(*[F.array(*[F.lit(float((p[0] - s[0]) ** 2 + (p[1] - s[1]) ** 2)) for s in hull]) for p in pivots])
    ahead = lambda p, test: F.zip_with(least, p, test)
    return F.exists(own, lambda p: F.forall(ahead(p, lambda a, b: a >= b), lambda t: t) & F.exists(ahead(p, lambda a, b: a > b), lambda t: t))


def surviving_tiles(tiling: Tiling, hull: list[Point], box: Box | None, pivots: list[Point], key_sites: list[Point] | None = None) -> DataFrame:
    """Fine tiles that may hold results, with their order key: those that meet the box and that no pivot dominates as a
    rectangle.  Coarse tiles are tested first and only the fine tiles below survivors are looked at."""
    kept = tiling.summary.withColumn("key", geometry.sumdist_box(key_sites or hull, F.col("xlo"), F.col("xhi"), F.col("ylo"), F.col("yhi")))
    if box is not None:
        kept = kept.where((F.col("xhi") >= box[0]) & (F.col("xlo") <= box[1]) & (F.col("yhi") >= box[2]) & (F.col("ylo") <= box[3]))
    if pivots:
        kept = kept.where(~_dominated_rectangle(hull, pivots))
    top = kept.where("level = 0").select("top")
    return kept.where("level = 1").join(top, "top", "left_semi")


def waves(
    tiling: Tiling, sites: list[Point] | DataFrame, first_wave: int = 16, growth: int = 4, key: str = "hull", reduce: bool = True, use_box: bool = True, use_rect_test: bool = True, interior: bool = True, log: dict | None = None,
) -> Iterator[tuple[DataFrame, float]]:
    """Best-first search over a store: after each wave (the results so far, the least sum of distances that an unread row
    may have).  ``log`` receives tiles and rows read, waves, entry and pair checks, results."""
    listed = site_list(sites)
    hull = reduce_sites(listed) if reduce else sorted(set(listed))
    ordering = hull if key == "hull" else sorted(set(listed))
    log = log if log is not None else {}
    log.update(tiles_read=0, rows_read=0, waves=0, entry_checks=0, pair_checks=0, results=0)
    plan = _Walk(tiling, hull, ordering, use_box, use_rect_test, interior and reduce, log)
    yield from (plan.on_driver if tiling.small() is not None else plan.on_cluster)(first_wave, growth)


@dataclass
class _Walk:
    """One best-first search over a store, with the list of rectangles on the driver (a checked number) or in the cluster."""

    tiling: Tiling
    hull: list[Point]
    ordering: list[Point]
    use_box: bool
    use_rect_test: bool
    interior: bool
    log: dict

    def __post_init__(self) -> None:
        x, y = F.col("x"), F.col("y")
        self.spark = self.tiling.summary.sparkSession
        self.dims = [geometry.squared(s, x, y) for s in self.hull]
        self.sure = geometry.inside_hull(self.hull, x, y) if self.interior else None
        self.key = None if self.ordering is self.hull else geometry.sumdist(self.ordering, x, y)
        self.roots = len(self.hull)

    def _least(self, tiles: dict[str, np.ndarray], sites: list[Point]) -> np.ndarray:
        """Least squared distances of rectangles to sites (tiles x sites)."""
        dx = [np.maximum(np.maximum(tiles["xlo"] - s[0], s[0] - tiles["xhi"]), 0) for s in sites]
        dy = [np.maximum(np.maximum(tiles["ylo"] - s[1], s[1] - tiles["yhi"]), 0) for s in sites]
        return np.stack([a * a + b * b for a, b in zip(dx, dy, strict=True)], axis=1)

    def on_driver(self, wave: int, growth: int) -> Iterator[tuple[DataFrame, float]]:
        """One job for each wave: its rows go through the kernels where they are read, survivors end on the driver as long as
        they are few, and else stay in the shared folder."""
        known = self.tiling.small()
        tiles = {c: known.column(c).to_numpy() for c in known.column_names}
        least, key = self._least(tiles, self.hull), np.sqrt(self._least(tiles, self.ordering)).sum(axis=1)
        done, box = np.zeros(len(key), bool), None
        schema = self.tiling.scan(self.spark, None, None).drop("tile", "zkey").schema
        table: pa.Table | None = None  # the results, if few
        stored: DataFrame | None = None  # the results, if many
        self.log["tiles"] = len(key)
        while True:
            alive = ~done
            if box is not None:
                alive &= (tiles["xhi"] >= box[0]) & (tiles["xlo"] <= box[1]) & (tiles["yhi"] >= box[2]) & (tiles["ylo"] <= box[3])
            if self.use_rect_test and table is not None and table.num_rows:
                asked = np.flatnonzero(alive)
                near = self._vectors(table)
                near = near[np.argsort(merge.totals(near, self.roots))[:RIVALS]]
                beaten, pairs = merge.dominated_by(least[asked], near)
                alive[asked[beaten]] = False
                self.log["entry_checks"] += len(asked)
                self.log["pair_checks"] += pairs
            order = np.flatnonzero(alive)
            order = order[np.lexsort((tiles["tile"][order], key[order]))]
            fresh = order[:wave]
            if not len(fresh) and self.log["waves"]:
                break
            ceiling = float(key[order[wave]]) if len(order) > wave else float("inf")
            done[fresh] = True
            rows = self.tiling.scan(self.spark, tiles["tile"][fresh].tolist(), box).select(*schema.names)
            pool = rows if stored is None else stored.unionByName(rows)
            local = self._local(pool)
            survivors = merge.small(local, merge.ONE_TASK_ROWS * 4) if stored is None else None
            if survivors is not None:
                both = survivors if table is None else pa.concat_tables([table, survivors.cast(table.schema)]).combine_chunks()
                table, pairs = merge.end_of(both, self.roots, self.roots)
                table = table.set_column(table.column_names.index("mg_pairs"), "mg_pairs", pa.array(np.zeros(table.num_rows, np.int64)))
                results, count = self.spark.createDataFrame(table.select(schema.names), schema), table.num_rows
                box = self._box_of(table) or box if self.use_box else None
            else:
                counted: dict = {}
                if table is not None:
                    pool = pool.unionByName(self.spark.createDataFrame(table.select(schema.names), schema))
                results = stored = cut(self._merged(pool, box, counted), "results")
                table, pairs, count = None, counted.get("pair_checks", 0), counted.get("survivors", 0)
                box = seeds.search_box(stored, self.hull) or box if self.use_box else None
            self.log.update(tiles_read=self.log["tiles_read"] + len(fresh), rows_read=self.log["rows_read"] + int(tiles["n"][fresh].sum()), waves=self.log["waves"] + 1, pair_checks=self.log["pair_checks"] + pairs, results=count, box=box)
            yield results, ceiling
            if ceiling == float("inf"):
                break
            wave *= growth

    def _local(self, rows: DataFrame) -> DataFrame:
        rows = merge.with_dims(rows, self.dims)
        rows = rows if self.sure is None else rows.withColumn("mg_sure", self.sure)
        rows = rows if self.key is None else rows.withColumn("mg_key", self.key.cast("double"))
        return merge.local_nondominated(rows, self.roots, self.roots)

    def _merged(self, pool: DataFrame, box: Box | None, counted: dict) -> DataFrame:
        return merge.nondominated(pool, self.dims, "auto", self.roots, _tiles(self.hull, pool, None, box, "l2"), self.sure, self.key, counted)

    def _vectors(self, table: pa.Table) -> np.ndarray:
        return merge._matrix(table, self.roots)

    def _box_of(self, table: pa.Table) -> Box | None:
        if not table.num_rows:
            return None
        r = np.sqrt(self._vectors(table).astype(float))
        sx, sy = (np.array([s[k] for s in self.hull], float) for k in (0, 1))
        return geometry.padded((float((sx - r).min(axis=1).max()), float((sx + r).max(axis=1).min()), float((sy - r).min(axis=1).max()), float((sy + r).max(axis=1).min())))

    def on_cluster(self, wave: int, growth: int) -> Iterator[tuple[DataFrame, float]]:
        """The same with rectangles as rows: for stores with more tiles than the driver should hold."""
        x, y = F.col("x"), F.col("y")
        fine = self.tiling.summary.where("level = 1")
        self.log["tiles"] = fine.count()
        box, pivots, results = None, [], None
        last: tuple[float, int] | None = None
        while True:
            left = surviving_tiles(self.tiling, self.hull, box, pivots if self.use_rect_test else [], self.ordering)
            if last is not None:  # what was read or dropped lies before this place of the order
                left = left.where((F.col("key") > last[0]) | ((F.col("key") == last[0]) & (F.col("tile") > last[1])))
            some = cut(left.orderBy("key", "tile").limit(wave + 1).select("tile", "key", "n"), "wave")
            ends = some.agg(F.count(F.lit(1)).alias("c"), F.max(F.struct("key", "tile")).alias("last")).first()
            if not ends.c and self.log["waves"]:
                break
            more = ends.c > wave
            fresh = some.where((F.col("key") < ends.last.key) | ((F.col("key") == ends.last.key) & (F.col("tile") < ends.last.tile))) if more else some
            mark = fresh.agg(F.max(F.struct("key", "tile")).alias("m"), F.count(F.lit(1)).alias("tiles"), F.sum("n").alias("rows")).first()
            rows = self.tiling.scan(self.spark, fresh, box).drop("tile", "zkey")
            counted: dict = {}
            results = cut(self._merged(rows if results is None else results.unionByName(rows), box, counted), "results")
            self.log.update(tiles_read=self.log["tiles_read"] + mark.tiles, rows_read=self.log["rows_read"] + (mark.rows or 0), waves=self.log["waves"] + 1, pair_checks=self.log["pair_checks"] + counted.get("pair_checks", 0), results=counted.get("survivors", 0))
            self.log["entry_checks"] += self.log["tiles"] if self.use_rect_test and pivots else 0
            box = seeds.search_box(results, self.hull) or box if self.use_box else None
            self.log["box"] = box
            pivots = [(r.x, r.y) for r in results.select("x", "y", geometry.sumdist(self.ordering, x, y).alias("key")).orderBy("key", "x", "y").limit(PIVOTS).collect()]
            yield results, ends.last.key if more else float("inf")
            if not more:
                break
            last, wave = (mark.m.key, mark.m.tile), wave * growth


def search_iter(tiling: Tiling, sites: list[Point] | DataFrame, first_wave: int = 16, growth: int = 4, use_box: bool = True, use_rect_test: bool = True, log: dict | None = None) -> Iterator[DataFrame]:
    """Results wave by wave: each DataFrame holds what became final with its wave, that is results whose sum of distances is
    below the least key of all unread tiles."""
    hull = reduce_sites(site_list(sites))
    order, floor = geometry.sumdist(hull, F.col("x"), F.col("y")), float("-inf")
    for results, ceiling in waves(tiling, sites, first_wave, growth, use_box=use_box, use_rect_test=use_rect_test, log=log):
        yield results.where((order < F.lit(ceiling)) & (order >= F.lit(floor)))
        floor = ceiling


def search_tiled(tiling: Tiling, sites: list[Point] | DataFrame, log: dict | None = None, **options) -> DataFrame:
    """The whole answer over a tiled store."""
    found = None
    for found, _ in waves(tiling, sites, log=log, **options):
        pass
    return found


def branch_and_bound_tiled(tiling: Tiling, sites: list[Point] | DataFrame, log: dict | None = None) -> DataFrame:
    """The external baseline over a store: rectangles and rows by the sum of distances to all sites, dominance on all
    sites, no box and no interior rule."""
    return search_tiled(tiling, sites, log, key="all_sites", reduce=False, use_box=False, interior=False)


def top_ranked_tiled(tiling: Tiling, sites: list[Point] | DataFrame, k: int, log: dict | None = None) -> DataFrame:
    """The ``k`` results with the least sum of distances to the hull sites (ties by id); stops at the wave that settles them."""
    hull = reduce_sites(site_list(sites))
    order, results = geometry.sumdist(hull, F.col("x"), F.col("y")), None
    for results, ceiling in waves(tiling, sites, log=log):
        if results.where(order < F.lit(ceiling)).limit(k).count() >= k:
            break
    return results.withColumn("rank_key", order).orderBy("rank_key", "id").limit(k)
