"""Site sets, walks and experiment runs."""

from __future__ import annotations

import json
import math
import random
import time
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, Row, SparkSession
from pyspark.sql import functions as F

from distsky.functions import geometry
from distsky.functions.geometry import Box
from distsky.functions.hull import Point, convex_hull
from distsky.operators import moving
from distsky.plans import trace
from distsky.sources.ship import ship
from distsky.sources.storage import cut

#: site sets used by the queries (SURVEY fixtures)
SITES: dict[str, list[Point]] = {
    "q_orders_4": [(4500, 4700), (5100, 4800), (4900, 5300), (4800, 5000)],
    "q_events_4": [(4600, 400), (5200, 500), (5000, 900), (4900, 650)],
    "q_lineitem_4": [(4900, 3400), (5400, 3500), (5200, 3900), (5100, 3700)],
    "q_one": [(5000, 5000)],
    "q_two": [(4000, 5000), (5200, 5600)],
    "q_collinear": [(3000, 3000), (4000, 4000), (5000, 5000)],
    "q_dup": [(4000, 5000), (5200, 5600), (4000, 5000), (4900, 4100)],
}


def random_sites(extent: Box, n: int, share: float, seed: int, rep: int = 0) -> list[Point]:
    """``n`` integer sites in a random square that covers ``share`` of the extent's area; the square is met."""
    rng = random.Random(f"{seed}:{n}:{share}:{rep}")
    side = max(2, math.floor(math.sqrt((extent[1] - extent[0]) * (extent[3] - extent[2]) * share)))
    x0, y0 = (rng.randint(math.floor(lo), max(math.floor(lo), math.floor(hi) - side)) for lo, hi in (extent[:2], extent[2:]))
    spot = lambda: rng.randint(0, side)
    fixed = [(0, spot()), (side, spot()), (spot(), 0), (spot(), side)] if n >= 4 else [(0, 0), (side, side)][:n]
    found = dict.fromkeys((x0 + a, y0 + b) for a, b in fixed)
    while len(found) < min(n, (side + 1) ** 2):
        found[(x0 + spot(), y0 + spot())] = None
    return list(found)[:n]


def walk(sites: list[Point], moves: int, seed: int) -> list[tuple[int, Point]]:
    """One site per step, in turn, by a vector of at most 2 % of the sites' square, reflected at its sides."""
    rng = random.Random(seed)
    xs, ys = [s[0] for s in sites], [s[1] for s in sites]
    lo, hi = (min(xs), min(ys)), (max(xs), max(ys))
    most = max(1, int(max(hi[0] - lo[0], hi[1] - lo[1]) * 0.02))
    now, out = list(sites), []
    for step in range(moves):
        k = step % len(sites)
        p = tuple(min(max(now[k][i] + rng.randint(-most, most), lo[i]), hi[i]) for i in (0, 1))
        now[k] = p
        out.append((k, p))
    return out


#: rows that a task takes at most (but for one strip of the tree) while the index is built; the results don't depend on it
TRACE_ROWS = 2_000_000

_TRACED = "part long, item long, method string, found string"
_LEAF = "part int, strip long, run long, xlo long, xhi long, ylo long, yhi long, px long, py long, x binary, y binary, nth binary"
_LEAVES = pa.schema([("part", pa.int32()), *[(c, pa.int64()) for c in ("strip", "run", "xlo", "xhi", "ylo", "yhi", "px", "py")], *[(c, pa.binary()) for c in ("x", "y", "nth")]])


def _trace(index: trace.Index, sites: list[Point], method: str) -> dict:
    began = time.perf_counter()
    found = trace.run(index, sites, method)
    found.pop("result", None)
    return found | {"ms": (time.perf_counter() - began) * 1000}


def _row(part: int, item: int, method: str, found: dict | None) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array([part], pa.int64()), pa.array([item], pa.int64()), pa.array([method]), pa.array([json.dumps(found)])], names=["part", "item", "method", "found"])


def _leaves(points: DataFrame, conditions: dict[int, Column], width: int) -> tuple[DataFrame, dict[int, int]]:
    """(the leaves of the trees over all rows of each part, a row each with its places and their numbers in the table, rows of a
    strip in each part).  Places are sorted by x, equal ones as in the table, and cut to strips of equally many; a strip is sorted in
    a task."""
    numbers = F.filter(F.array(*[F.when(c, F.lit(k)) for k, c in conditions.items()]), lambda k: k.isNotNull())
    rows = points.where("x is not null and y is not null").select("x", "y", F.monotonically_increasing_id().alias("nth"), numbers.alias("parts"))
    rows = rows.select(F.explode("parts").alias("part"), "x", "y", "nth").repartitionByRange(width, "part", "x", "nth").sortWithinPartitions("part", "x", "nth")
    rows = cut(rows.withColumn("at", F.monotonically_increasing_id()), "sorted")
    chunk, within = F.shiftright("at", 33), F.col("at").bitwiseAND(F.lit((1 << 33) - 1))
    counts = {(r.chunk, r.part): r.n for r in rows.groupBy(chunk.alias("chunk"), "part").agg(F.count(F.lit(1)).alias("n")).collect()}  # a row for each task and part
    total = {k: sum(n for (_, part), n in counts.items() if part == k) for k in conditions}
    per = {k: trace.strip_rows(n) for k, n in total.items() if n}
    if not per:
        return rows, per
    # from a row's place in its chunk to that in its part
    shifts, before = [0] * ((max(c for c, _ in counts) + 1) * len(conditions)), dict.fromkeys(conditions, 0)
    for c in sorted({c for c, _ in counts}):
        first = 0
        for k in sorted(conditions):
            shifts[c * len(conditions) + k] = before[k] - first
            first += counts.get((c, k), 0)
            before[k] += counts.get((c, k), 0)
    rank = within + F.lit(shifts)[(chunk * len(conditions) + F.col("part")).cast("int")]
    strip = F.floor(rank / F.lit([per.get(k, 1) for k in sorted(conditions)])[F.col("part")])

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        if not (got := [b for b in batches if b.num_rows]):
            return
        part, strip, rank, x, y, nth = (np.concatenate([b.column(c).to_numpy() for b in got]) for c in ("part", "strip", "rank", "x", "y", "nth"))
        order = np.lexsort((rank, y, strip, part))
        part, strip, x, y, nth = (v[order] for v in (part, strip, x, y, nth))
        new = np.flatnonzero((np.diff(part, prepend=-1) != 0) | (np.diff(strip, prepend=-1) != 0))
        for a, b in zip(new, [*new[1:], len(x)], strict=True):
            starts = np.arange(a, b, trace.FANOUT)
            ends = np.append(starts[1:], b)
            boxes = [f.reduceat(v[:b], starts) for v in (x, y) for f in (np.minimum, np.maximum)]
            own = [[v[i:j].tobytes() for i, j in zip(starts, ends, strict=True)] for v in (x, y, nth)]
            runs = np.arange(len(starts))
            yield pa.RecordBatch.from_arrays([pa.array(v, f.type) for v, f in zip((np.full_like(runs, part[a]), np.full_like(runs, strip[a]), runs, *boxes, x[starts], y[starts], *own), _LEAVES, strict=True)], schema=_LEAVES)

    dealt = rows.select("part", strip.cast("long").alias("strip"), rank.alias("rank"), "x", "y", "nth").repartition(width, "part", "strip")
    return cut(dealt.mapInArrow(pack, _LEAF), "leaves"), per


def _trees(leaves: DataFrame, per: dict[int, int]) -> dict[int, tuple]:
    """(boxes, members above the leaves) of the tree of each part."""

    def boxes(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield pa.RecordBatch.from_arrays([pa.array([np.stack([b.column(c).to_numpy().astype(float) for c in b.schema.names], axis=1).tobytes()])], names=["found"])

    got = leaves.select("part", "strip", "run", "xlo", "xhi", "ylo", "yhi").mapInArrow(boxes, "found binary").collect()  # 56 bytes for each 50 rows
    found = np.concatenate([np.frombuffer(r.found).reshape(-1, 7) for r in got])
    found = found[np.lexsort((found[:, 2], found[:, 1], found[:, 0]))]
    out = {}
    for k in per:
        own = np.ascontiguousarray(found[found[:, 0] == k, 3:])
        up, members = trace.above(own)
        out[k] = ([own, *up], members)
    return out


def _regions(boxes: np.ndarray, sites: list[Point], times: int) -> Box:
    """Where a walk on the cell graph needs all places: the first box, which the place nearest to the first vertex gives, and beside
    it ``times`` the widest leaf there."""
    hull = convex_hull(sites)
    (qx, qy), mid = hull[0], np.maximum
    least = np.hypot(mid(abs(boxes[:, 0] - hull[0][0]), abs(boxes[:, 1] - qx)), mid(abs(boxes[:, 2] - qy), abs(boxes[:, 3] - qy))).min()
    r = [math.dist(hull[0], v) + least for v in hull]
    xlo, xhi, ylo, yhi = (pick(v[axis] + sign * d for v, d in zip(hull, r, strict=True)) for axis in (0, 1) for pick, sign in ((min, -1), (max, 1)))
    near = boxes[(boxes[:, 0] <= xhi) & (boxes[:, 1] >= xlo) & (boxes[:, 2] <= yhi) & (boxes[:, 3] >= ylo)]
    wide = times * max(1.0, float((near[:, 1] - near[:, 0]).max(initial=0)), float((near[:, 3] - near[:, 2]).max(initial=0)))
    return xlo - wide, xhi + wide, ylo - wide, yhi + wide


def _searched(leaves: DataFrame, jobs: dict[tuple[int, int, str], Box], trees: dict[int, tuple], per: dict[int, int], sites: list[list[Point]]) -> list[Row]:
    """Searches over the whole trees and cell graphs, a task each: leaves that touch a search's box are dealt to it with their
    places.  No search opens another leaf, as its rectangle is beaten by a place that comes before it."""
    spark, names, ends = leaves.sparkSession, list(jobs), list(jobs.values())
    shared = spark.sparkContext.broadcast(trees)
    touched = [F.when((F.col("part") == k) & (F.col("xlo") <= box[1]) & (F.col("xhi") >= box[0]) & (F.col("ylo") <= box[3]) & (F.col("yhi") >= box[2]), F.lit(n)) for n, ((k, _, _), box) in enumerate(jobs.items())]
    dealt = leaves.select("strip", "run", "x", "y", "nth", F.explode(F.filter(F.array(*touched), lambda n: n.isNotNull())).alias("job"))

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows = pa.Table.from_batches(got) if (got := list(batches)) else None
        for job in rows.column("job").unique().to_pylist() if rows else []:
            (k, i, method), box, (boxes, members) = names[job], ends[job], shared.value[names[job][0]]
            own = rows.filter(pc.field("job") == job).sort_by([("strip", "ascending"), ("run", "ascending")])
            held = {c: [np.frombuffer(v, np.int64) for v in own.column(c).to_pylist()] for c in ("x", "y", "nth")}
            x, y, nth = (np.concatenate(v) for v in held.values())
            if method == "cell_graph":
                order = np.argsort(nth)  # as in the table
                order = order[(x[order] >= box[0]) & (x[order] <= box[1]) & (y[order] >= box[2]) & (y[order] <= box[3])]
                index = trace.Index.of(x[order], y[order])
                index.known, index.extent = box, tuple(f(boxes[0][:, n]) for n, f in enumerate((np.min, np.max, np.min, np.max)))
            else:
                index, at = trace.Index.of(x, y), np.cumsum([0, *map(len, held["x"])])
                leaf = own.column("strip").to_numpy() * -(-per[k] // trace.FANOUT) + own.column("run").to_numpy()
                index.tree = boxes, [{n: np.arange(a, b) for n, a, b in zip(leaf.tolist(), at, at[1:], strict=False)}, *members]
            try:
                yield _row(k, i, method, _trace(index, sites[i], method))
            except trace.Short:  # a larger box is needed
                yield _row(k, i, method, None)

    return dealt.repartitionById(len(jobs), F.col("job")).mapInArrow(work, _TRACED).collect()  # a row for each search


def _search_boxes(places: DataFrame, parts: list[int], sites: list[list[Point]]) -> dict[tuple[int, int], Box]:
    """The search box of each site set in each part, from one pass over the places."""
    hulls = [convex_hull(group) for group in sites]
    corners = range(max(map(len, hulls)))  # a hull of fewer corners repeats its last one
    sets = F.array(*[F.struct(F.lit(i).alias("item"), *[F.lit(float(c)).alias(f"{axis}{n}") for n in corners for axis, c in zip("ab", hull[min(n, len(hull) - 1)], strict=True)]) for i, hull in enumerate(hulls)])
    near = places.select("x", "y", "parts", F.inline(sets))
    square = lambda d: d * d
    r = [F.sqrt(square(F.col("x") - F.col(f"a{n}")) + square(F.col("y") - F.col(f"b{n}"))) for n in corners]
    least, greatest = ((lambda found, f=f: f(*found) if len(found) > 1 else found[0]) for f in (F.least, F.greatest))
    reach = [pick([F.col(f"{axis}{n}") + sign * r[n] for n in corners]) for axis in "ab" for pick, sign in ((least, -1), (greatest, 1))]
    rows = near.groupBy("parts", "item").agg(*[(F.min if n % 2 else F.max)(end) for n, end in enumerate(reach)]).collect()  # a row for each mix of parts and site set
    boxes = {}
    for k in parts:
        for i in range(len(sites)):
            xlo, xhi, ylo, yhi = zip(*[row[2:] for row in rows if row[0] >> k & 1 and row[1] == i], strict=True)
            boxes[k, i] = geometry.padded((max(xlo), min(xhi), max(ylo), min(yhi)))
    return boxes


def compare_parts(points: DataFrame, parts: dict, extent: Box, settings: list[tuple[int, float]], reps: int, seed: int = 1) -> dict:
    """:func:`compare` for each of several parts of a table (at most 31), given by conditions on its rows; they share the passes
    over the table."""
    spark, sites = points.sparkSession, [random_sites(extent, n, share, seed, rep) for n, share in settings for rep in range(reps)]
    ship(spark)
    conditions = dict(enumerate(parts.values()))
    rows = points.agg(*[F.count(F.when(c, F.lit(1))).alias(f"n{k}") for k, c in conditions.items()]).first()
    leaves, per = _leaves(points, conditions, max(2 * spark.sparkContext.defaultParallelism, -(-sum(rows) // TRACE_ROWS)))
    found: dict = {}
    if per:
        trees = _trees(leaves, per)
        some = leaves.select(F.col("px").alias("x"), F.col("py").alias("y"), F.expr("shiftleft(1, part)").alias("parts"))  # any places bound a search
        boxes, times = _search_boxes(some, list(per), sites), 1
        jobs = {(k, i, m): boxes[k, i] for m in trace.METHODS if m != "cell_graph" for k, i in boxes}
        left = list(boxes)  # walks on the cell graph
        while jobs or left:
            jobs |= {(k, i, "cell_graph"): _regions(trees[k][0][0], sites[i], times) for k, i in left}
            traced = {(row.part, row.item, row.method): json.loads(row.found) for row in _searched(leaves, jobs, trees, per, sites)}
            found |= {job: counts for job, counts in traced.items() if counts is not None}
            jobs, left, times = {}, [job[:2] for job, counts in traced.items() if counts is None], 2 * times
    out: dict = {name: [] for name in parts}
    for p, name in enumerate(parts):
        for k, (n, share) in enumerate(settings):
            for method in trace.METHODS:
                total: dict[str, float] = {}
                for rep in range(reps):
                    for what, v in found.get((p, k * reps + rep, method), {}).items():
                        total[what] = total.get(what, 0) + v
                out[name].append({"method": method, "n": n, "share": share, **{what: v / reps for what, v in total.items()}})
    return out


def compare(points: DataFrame, extent: Box, settings: list[tuple[int, float]], reps: int, seed: int = 1) -> list[dict]:
    """W1-W3 in exact search order: for each (number of sites, area share) the mean checks, nodes, visits and results of each
    method over random site sets.  Rows without a place are in no index."""
    return compare_parts(points, {None: F.lit(True)}, extent, settings, reps, seed)[None]


def timed(run) -> tuple[float, int]:  # noqa: ANN001
    begin = time.perf_counter()
    rows = run().count()
    return time.perf_counter() - begin, rows


def action_shares(sites: list[Point], moves: list[tuple[int, Point]]) -> dict[str, float]:
    """C8: how often a walk needs nothing, a patch or a rebuild; geometry of the hulls alone."""
    now, counts = dict(enumerate(sites)), {}
    for who, to in moves:
        old, at = convex_hull(list(now.values())), now[who]
        now[who] = to
        action, _ = moving.classify(old, convex_hull(list(now.values())), at, to)
        counts[action] = counts.get(action, 0) + 1
    return {k: v / max(1, len(moves)) for k, v in sorted(counts.items())}


def density_parts(shares: tuple[float, ...] = (0.016, 0.07, 0.12, 0.15, 0.34)) -> dict[float, Column]:
    """W3: hash samples of one table as point classes of different density (the workload's own parameter), as conditions on its rows."""
    bucket = F.pmod(F.xxhash64("id", "x", "y"), F.lit(10_000))
    return {s: bucket < int(s * 10_000) for s in shares}
