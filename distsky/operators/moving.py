"""Upkeep of the answer while sites move.

A move changes the answer only where the inside-flag or the near chain of a point differs between the two hulls.
Unaffected results stay, unaffected others stay out; the affected points inside the new search box are
compared with the unaffected results and with each other.  Hulls without area are handled by a full search."""

from __future__ import annotations

import math
import operator
import time
from collections.abc import Iterator
from dataclasses import dataclass, replace
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from distsky.functions import geometry, visible
from distsky.functions.hull import Point, convex_hull
from distsky.operators import index_search, merge, mixed, planar, seeds
from distsky.sources.ship import ship
from distsky.sources.storage import cut


@dataclass
class State:
    """Sites by object, and the current answer."""

    sites: dict[int, Point]
    result: DataFrame
    version: int = 0
    table: pa.Table | None = None  # the answer's rows, if few
    static: DataFrame | None = None  # S(A) of the table, for mixed answers
    places: Answer | None = None  # the answer's places, where upkeep goes by places

    @property
    def hull(self) -> list[Point]:
        return convex_hull(list(self.sites.values()))


def _contains(outer: list[Point], p: Point) -> bool:
    from distsky.functions.hull import cross

    return all(cross(a, b, p) >= 0 for a, b in zip(outer, outer[1:] + outer[:1], strict=True))


def nesting(old: list[Point], new: list[Point]) -> str:
    """equal, grow (old inside new), shrink, or overlap.  Growth never deletes, shrinking never inserts."""
    if set(old) == set(new):
        return "equal"
    if len(old) < 3 or len(new) < 3:
        return "degenerate"
    if all(_contains(new, p) for p in old):
        return "grow"
    return "shrink" if all(_contains(old, p) for p in new) else "overlap"


def classify(old: list[Point], new: list[Point], moved: Point | None = None, to: Point | None = None) -> tuple[str, str]:
    """(action, pattern).  Patterns name the shape of the change: I nothing, II growth, III shrinking, IV and V a vertex that
    moves and stays one, whose old and new visible regions divide the plane into six (IV) or seven (V) regions, f anything
    else.  The answer never depends on them."""
    kind = nesting(old, new)
    if kind == "equal":
        return "NOP", "I"
    if kind == "degenerate":
        return "REBUILD", "f"
    others_same = moved is None or set(old) - {moved} == set(new) - {to}
    if not others_same:
        return "REBUILD", "f"
    if kind == "grow":
        return "PATCH_GROW", "II"
    if kind == "shrink":
        return "PATCH_SHRINK", "III"
    return "PATCH_SHIFT", "V" if regions(old, new, moved, to) >= 7 else "IV"


def regions(old: list[Point], new: list[Point], moved: Point, to: Point) -> int:
    """How many of the label regions of a move have area: inside both hulls, only the new, only the old, seen from
    both places, only from the old, only from the new, and from neither.  The lines of all edges divide the plane into cells;
    a point is taken in each, around every crossing and far out between neighbouring directions."""
    lines = [(a, b) for h in (old, new) for a, b in zip(h, h[1:] + h[:1], strict=True)]
    scale = max(1.0, *(math.hypot(b[0] - a[0], b[1] - a[1]) for a, b in lines))
    angles = sorted({math.atan2(s * (b[1] - a[1]), s * (b[0] - a[0])) for a, b in lines for s in (1, -1)})
    between = [(u + v) / 2 for u, v in zip(angles, [*angles[1:], angles[0] + 2 * math.pi], strict=True)]

    def labels(marks: set[tuple[float, float]]) -> int:
        spots = np.array([(px + scale * 1e-6 * math.cos(w), py + scale * 1e-6 * math.sin(w)) for px, py in marks for w in between])
        (was, before), (now, after) = visible._seen(old, spots[:, 0], spots[:, 1]), visible._seen(new, spots[:, 0], spots[:, 1])
        never = np.zeros(len(spots), bool)
        b, a = before.get(moved, never), after.get(to, never)
        return len(np.unique(np.select([was & now, now, was, b & a, b, a], range(6), 6)))

    marks = {(float(p[0]), float(p[1])) for p in (*old, *new)}
    if (found := labels(marks)) == 7:  # the vertices alone show them all
        return found
    for i, ((ax, ay), (bx, by)) in enumerate(lines):
        for (cx, cy), (dx, dy) in lines[:i]:
            turn = (bx - ax) * (dy - cy) - (by - ay) * (dx - cx)
            if turn:
                t = ((cx - ax) * (dy - cy) - (cy - ay) * (dx - cx)) / turn
                marks.add((ax + t * (bx - ax), ay + t * (by - ay)))
    return labels(marks)


#: an answer of at most so many rows is also kept as a table of the driver, and updated there
SMALL_ROWS = 20_000


def _small(df: DataFrame) -> pa.Table | None:
    """The rows, if there are at most ``SMALL_ROWS``."""
    return merge.small(df, SMALL_ROWS)


def _vectors(table: pa.Table, hull: list[Point], attrs: dict[str, str] | None) -> np.ndarray:
    x, y = (table.column(c).to_numpy() for c in ("x", "y"))
    dims = [(x - s[0]) ** 2 + (y - s[1]) ** 2 for s in hull]
    return np.stack(dims + [table.column(c).to_numpy() * (1 if way == "min" else -1) for c, way in (attrs or {}).items()], axis=1)


def _box(table: pa.Table, hull: list[Point]) -> geometry.Box | None:
    """The search box that the rows of a small answer give."""
    if not table.num_rows:
        return None
    r = np.sqrt(_vectors(table, hull, None).astype(float))
    sx, sy = (np.array([s[k] for s in hull], float) for k in (0, 1))
    return geometry.padded((float((sx - r).min(axis=1).max()), float((sx + r).max(axis=1).min()), float((sy - r).min(axis=1).max()), float((sy + r).max(axis=1).min())))


#: places outside of the hull that survive their tasks, of all tasks, that may meet on the driver (16 bytes each)
MEET_PLACES = 1_000_000
_PLACE = pa.schema([("x", pa.int64()), ("y", pa.int64())])
#: tiles on a side of the table's extent of which the driver holds a place each
_SPOTS = 64


@dataclass
class Answer:
    """The places of an answer: all inside of the hull, and these outside of it."""

    hull: list[Point]
    outside: pa.Table


class Places:
    """The distinct places of a table, dealt to all tasks once.  Rows at a place share its fate, so upkeep goes by places.  Those
    inside of the hull are told by the hull and stay where they are; of the others a task keeps those that none of its own dominates,
    the survivors meet on the driver, and what is left goes to all tasks once more, to meet the places inside.  Rows are looked up when
    they are asked for.  Rows without a place are in no answer.  Places need integer coordinates."""

    def __init__(self, points: DataFrame):
        self.points, width = points, points.sparkSession.sparkContext.defaultParallelism
        ship(points.sparkSession)
        dealt = points.select("x", "y").where("x is not null and y is not null").distinct().repartition(width)
        self.stored = cut(dealt.sortWithinPartitions("y", "x"), "places")  # so a box reads few pages
        self.each = max(1, MEET_PLACES // max(1, self.stored.rdd.getNumPartitions()))
        ends = self.stored.agg(*[f(c).alias(f"{c}{n}") for c in "xy" for n, f in enumerate((F.min, F.max))]).first()
        tile = [F.floor((F.col(c) - F.lit(ends[f"{c}0"])) / F.lit(max(1.0, ((ends[f"{c}1"] or 0) - (ends[f"{c}0"] or 0)) / _SPOTS))) for c in "xy"]
        found = self.stored.groupBy(*tile).agg(F.min(F.struct("x", "y")).alias("p")).select("p.x", "p.y").collect()  # a checked number of tiles
        self.spots = pa.Table.from_pylist([r.asDict() for r in found], _PLACE)  # places all over the table: any of them bounds a search box

    def rows(self, found: Answer) -> DataFrame:
        """The rows of the table at the places found."""
        spark, x, y = self.points.sparkSession, F.col("x"), F.col("y")
        inside = geometry.inside_hull(found.hull, x, y) if len(found.hull) > 2 else F.lit(False)
        outside = F.broadcast(spark.createDataFrame(found.outside, "x long, y long").withColumn("outside_hull", F.lit(True)))
        return self.points.join(outside, ["x", "y"], "left").where(inside | F.col("outside_hull")).select(*self.points.columns)

    def answer(self, new: list[Point], old: list[Point] | None = None, known: Answer | None = None, shrink: bool = False) -> Answer | None:
        """The answer's places for a hull: from those of the hull before and the affected places inside the new box, or from all.
        None if more places survive their tasks than may meet."""
        if old is None or known is None:
            pool = self._survivors(new, None, False)
        else:
            x, y = (known.outside.column(c).to_numpy() for c in ("x", "y"))
            # shrinking: nothing can enter, only what was inside is looked for
            held = known.outside if shrink else known.outside.filter(pa.array(~visible.affected_rows(old, new, x, y)))
            fresh = self._survivors(new, old, shrink)
            pool = fresh if fresh is None else pa.concat_tables([held, fresh]).combine_chunks()
        if pool is None:
            return None
        if pool.num_rows:
            pool = pool.filter(pa.array(planar.nondominated(*(pool.column(c).to_numpy() for c in ("x", "y")), new))).combine_chunks()
        if pool.num_rows and len(new) > 2:
            pool = pool.filter(pa.array(~self._beaten_inside(pool, new))).combine_chunks()
        return Answer(new, pool)

    def _survivors(self, new: list[Point], old: list[Point] | None, shrink: bool) -> pa.Table | None:
        """Places outside of the hull (with a hull before the affected ones; ``shrink``: those that were inside) that no place of
        their task dominates."""
        each, box = self.each, _box(self.spots, new)

        def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            found = _PLACE.empty_table()
            for x, y in _steps(batches):  # bounded by the survivors and one step
                inside = planar.inside(x, y, new)
                asked = ~inside if old is None else ~inside & (planar.inside(x, y, old) if shrink else visible.affected_rows(old, new, x, y))
                held = inside | asked  # the unaffected ones outside are known already
                before = found.num_rows
                x, y = (np.concatenate([found.column(c).to_numpy(), v[held]]) for c, v in (("x", x), ("y", y)))
                asked = np.concatenate([np.ones(before, bool), asked[held]])
                stay = planar.nondominated(x, y, new, asked) if len(x) else asked
                found = pa.table({"x": x[stay], "y": y[stay]}, _PLACE)
            if found.num_rows:
                yield from found.to_batches() if found.num_rows <= each else [pa.RecordBatch.from_pylist([{"x": None, "y": None}], _PLACE)]

        found = self._within(box).mapInArrow(work, "x long, y long").toArrow()  # a checked number of each task
        return None if found.column("x").null_count else found.cast(_PLACE).combine_chunks()

    def _within(self, box: geometry.Box | None) -> DataFrame:
        xlo, xhi, ylo, yhi = (math.floor(v) if k % 2 == 0 else math.ceil(v) for k, v in enumerate(box or (0, 0, 0, 0)))
        return self.stored if box is None else self.stored.where(F.col("x").between(xlo, xhi) & F.col("y").between(ylo, yhi))

    def _beaten_inside(self, some: pa.Table, new: list[Point]) -> np.ndarray:
        """Which of some places outside of the hull a place inside dominates; such a one is no farther from the border."""
        x, y = (some.column(c).to_numpy() for c in ("x", "y"))
        reach = float(planar.gaps(x, y, new).max()) + 1e-6

        def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            beaten = np.zeros(len(x), bool)
            for rx, ry in _steps(batches):
                left = np.flatnonzero(~beaten)
                beaten[left] = planar.beaten_by(x[left], y[left], rx, ry, new)
            yield pa.RecordBatch.from_arrays([pa.array(np.flatnonzero(beaten), pa.int64())], names=["place"])

        px, py = F.col("x"), F.col("y")
        edges = [((py - a[1]) * (b[0] - a[0]) - (px - a[0]) * (b[1] - a[1]), reach * math.dist(a, b)) for a, b in zip(new, new[1:] + new[:1], strict=True)]
        rim = reduce(operator.or_, [turn <= most for turn, most in edges])
        hull = (*[f(v[0] for v in new) for f in (min, max)], *[f(v[1] for v in new) for f in (min, max)])
        near = self._within(hull).where(geometry.inside_hull(new, px, py) & rim)
        beaten = np.zeros(len(x), bool)
        beaten[near.mapInArrow(work, "place long").toArrow().column("place").to_numpy()] = True
        return beaten


def _steps(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Places of some batches at a time."""
    held: list[pa.RecordBatch] = []
    rows = 0
    for batch in batches:
        held.append(batch)
        rows += batch.num_rows
        if rows >= _STEP:
            yield _arrays(held)
            held, rows = [], 0
    if held:
        yield _arrays(held)


def _arrays(held: list[pa.RecordBatch]) -> tuple[np.ndarray, np.ndarray]:
    return tuple(np.concatenate([b.column(c).to_numpy(zero_copy_only=False) for b in held]) for c in ("x", "y"))


#: places that a task of upkeep looks at in one step
_STEP = 1_000_000


def update(state: State, moves: dict[int, Point], points: DataFrame, rule: str = "chain", attrs: dict[str, str] | None = None, log: dict | None = None, narrow=None, places: Places | None = None) -> State:  # noqa: ANN001
    """The state after the sites of ``moves`` have moved.  ``rule="pattern"`` recomputes on pattern f, ``"chain"`` patches any
    change between hulls with area (and logs PATCH for it).  Affected points come from one scan of ``points`` with the box as a
    filter (``narrow(box)``, if given, prunes the scan); an answer of few rows is patched on the driver.  With ``places`` of the
    table all of this goes by places, unless too many survive."""
    sites = state.sites | moves
    old, new = state.hull, convex_hull(list(sites.values()))
    single = next(iter(moves.items())) if len(moves) == 1 else None
    action, pattern = classify(old, new, state.sites.get(single[0]) if single else None, single[1] if single else None)
    if action == "REBUILD" and rule == "chain" and len(old) > 2 and len(new) > 2:
        action = "PATCH"
    if log is not None:
        log.update(action=action, pattern=pattern)
    if action == "NOP":
        return replace(state, sites=sites, version=state.version + 1)
    if places is not None and not attrs:
        known = places.answer(new, None if action == "REBUILD" else old, state.places, action == "PATCH_SHRINK")
        if known is not None:
            return State(sites, places.rows(known), state.version + 1, places=known)
    if action == "REBUILD":
        found = mixed.search(points, list(sites.values()), attrs) if attrs else index_search.search(points, list(sites.values()), narrow=narrow)
        return State(sites, found, state.version + 1, static=state.static)
    table = state.table if state.table is not None else _small(state.result)
    static = state.static
    if attrs and static is None:
        static = cut(mixed.static_skyline(points, attrs), "static")
    x, y = F.col("x"), F.col("y")
    dims = mixed._dims(new, attrs) if attrs else [geometry.squared(s, x, y) for s in new]
    if attrs:
        box = seeds.search_box(static, new, union=True)
    else:
        box = _box(table, new) if table is not None else seeds.search_box(state.result, new)
    shrink = action == "PATCH_SHRINK" and not attrs  # nothing can enter: the point table is not read
    near = None
    if not shrink:
        near = (narrow(box).select(*points.columns) if narrow and box else points).where(visible.affected(old, new, x, y))
        near = near.where(geometry.in_box(box, x, y)) if box is not None else near
    if table is not None:
        unmoved = table.select(points.columns) if shrink else table.select(points.columns).filter(pa.array(~visible.affected_rows(old, new, table.column("x").to_numpy(), table.column("y").to_numpy())))
        fresh = table.select(points.columns).slice(0, 0) if shrink else _small(near)
        if fresh is None:  # many affected rows: only those that survive their partitions
            fresh = _small(merge.local_nondominated(merge.with_dims(near, dims), len(dims), len(new)).select(*points.columns))
        if fresh is not None:
            pool = pa.concat_tables([unmoved, fresh.cast(unmoved.schema)]).combine_chunks()
            if pool.num_rows:
                pool = pool.filter(pa.array(merge.nondominated_mask(_vectors(pool, new, attrs), len(new))[0]))
            if log is not None:
                log.update(affected=fresh.num_rows + table.num_rows - unmoved.num_rows, size=pool.num_rows)
            return State(sites, points.sparkSession.createDataFrame(pool, points.schema), state.version + 1, pool, static)
    kept = state.result.select(*points.columns)
    pool = kept if shrink else kept.where(~visible.affected(old, new, x, y)).unionByName(near)
    return State(sites, cut(merge.nondominated(pool, dims, "auto", len(new), None if attrs or box is None else (geometry.dominator_box(new, x, y), max(1.0, (box[1] - box[0]) / 50))), "version"), state.version + 1, static=static)


def delta(old: DataFrame, new: DataFrame, version: int) -> DataFrame:
    """(version, id, op): what entered and what left."""
    ids = lambda df: df.select("id")
    added = ids(new).exceptAll(ids(old)).withColumn("op", F.lit("+"))
    gone = ids(old).exceptAll(ids(new)).withColumn("op", F.lit("-"))
    return added.unionByName(gone).select(F.lit(version).cast("long").alias("version"), "id", "op")


def replay(points: DataFrame, sites: dict[int, Point], moves: list[tuple[int, Point]], policy: str = "update", rule: str = "chain", attrs: dict[str, str] | None = None, log: list | None = None, narrow=None) -> State:  # noqa: ANN001
    """Moves one after another; ``policy`` "update" keeps the answer, "recompute" searches after every move.  Versions with many
    rows are written to the shared folder, so no plan grows with the number of moves."""
    find = (lambda s: mixed.search(points, s, attrs)) if attrs else (lambda s: index_search.search(points, s, narrow=narrow))

    def fresh(now: dict[int, Point], version: int, static: DataFrame | None = None) -> State:
        rows = find(list(now.values()))
        table = _small(rows)
        return State(now, cut(rows, "version") if table is None else points.sparkSession.createDataFrame(table, rows.schema), version, table, static)

    state = fresh(dict(sites), 0)
    for step, (who, where) in enumerate(moves):
        entry: dict = {"step": step, "qid": who}
        began = time.perf_counter()
        if policy == "recompute":
            state = fresh(state.sites | {who: where}, state.version + 1)
        else:
            state = update(state, {who: where}, points, rule, attrs=attrs, log=entry, narrow=narrow)
            if state.table is None and entry["action"] == "REBUILD":
                state = replace(state, table=_small(state.result))
        if log is not None:
            log.append(entry | {"size": state.table.num_rows if state.table is not None else state.result.count(), "ms": (time.perf_counter() - began) * 1000})
    return state


def sites_asof(reports: DataFrame, at: str, group: list[int] | None = None) -> DataFrame:
    """Latest position of each object at a time (an as-of lookup): ties by event id."""
    rows = reports.where(F.col("ts") <= F.lit(at).cast("timestamp"))
    if group is not None:
        rows = rows.where(F.col("user_id").isin(group))
    return rows.groupBy("user_id").agg(F.max_by(F.struct("x", "y"), F.struct("ts", "id")).alias("p")).select(F.col("user_id").alias("qid"), "p.x", "p.y")


def reports_between(reports: DataFrame, start: str, end: str) -> DataFrame:
    return reports.where((F.col("ts") >= F.lit(start).cast("timestamp")) & (F.col("ts") < F.lit(end).cast("timestamp")))


def moves_of(reports: DataFrame) -> DataFrame:
    """Each report with the position it replaces."""
    w = Window.partitionBy("user_id").orderBy("ts", "id")
    return reports.select("user_id", "ts", "id", F.lag("x").over(w).alias("from_x"), F.lag("y").over(w).alias("from_y"), F.col("x").alias("to_x"), F.col("y").alias("to_y")).where("from_x is not null")
