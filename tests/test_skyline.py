"""Search methods against the definition: fixtures, ties, random grids."""

import math
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from distsky.functions import geometry, visible
from distsky.functions.hull import convex_hull, extreme_points, reduce_sites, sweep_hull
from distsky.operators import baselines, cell_search, cells, general, index_search, merge, mixed, moving, seeds
from distsky.plans import metrics, trace, workloads
from distsky.sources import io, tiles


def truth(points, sites, attrs=()):
    v = {p[0]: [(p[1] - a) ** 2 + (p[2] - b) ** 2 for a, b in sites] + list(p[3:]) for p in points}
    beats = lambda a, b: all(x <= y for x, y in zip(a, b)) and a != b
    return {i for i in v if not any(beats(w, v[i]) for w in v.values())}


def frame(spark, points, extra=""):
    return spark.createDataFrame(points, "id long, x long, y long" + extra)


def ids(df):
    return {r.id for r in df.select("id").collect()}


FIXTURES = {
    "sum_order": ([(0, 0), (100, 0), (0, 10)], [(1, 95, 0), (2, -1, 0)], {1, 2}),
    "near_chain_tie": ([(1, 7), (8, 0), (8, 2)], [(1, 4, 2), (2, 6, 4)], {2}),
    "equal_vectors": ([(0, 0), (10, 0)], [(1, 0, 5), (2, 0, -5), (3, 0, 6)], {1, 2}),
    "nearest_tie": ([(0, 0), (10, 0)], [(1, 3, 0), (2, -3, 0)], {1}),
    "cell_touch": ([(0, 0), (10, 0), (10, 4)], [(1, 3, 0), (2, -3, 0)], {1}),
    "twins": ([(0, 0), (9, 1), (3, 8)], [(1, 20, 20), (2, 20, 20), (3, 30, 30)], {1, 2}),
}


@pytest.mark.parametrize("name", FIXTURES)
def test_fixtures(spark, name):
    sites, points, want = FIXTURES[name]
    df = frame(spark, points)
    assert truth(points, sites) == want
    assert ids(index_search.search(df, sites)) == want
    assert ids(index_search.search(df, sites, cells=cells.build(df))) == want
    assert ids(baselines.branch_and_bound(df, sites)) == want
    assert ids(cell_search.search(df, cells.build(df), sites)) == want


def test_hotels(spark):
    rows = [("a", 0.5, 200.0), ("b", 2.0, 150.0), ("c", 2.5, 25.0), ("d", 4.0, 125.0), ("e", 1.5, 100.0), ("f", 3.0, 75.0)]
    df = spark.createDataFrame(rows, "name string, far double, price double")
    for algo in ("sort", "dnc", "bnl", "nn", "index", "window", "pairs"):
        assert {r.name for r in general.skyline(df, {"far": "min", "price": "min"}, algo).collect()} == {"a", "c", "e"}, algo


@pytest.mark.parametrize("seed", range(4))
def test_methods_agree(spark, seed):
    rng = random.Random(seed)
    wide = 12 if seed % 2 else 500
    points = [(i, rng.randint(0, wide), rng.randint(0, wide)) for i in range(150)]
    sites = [(rng.randint(0, wide), rng.randint(0, wide)) for _ in range(rng.randint(1, 6))]
    want, df = truth(points, sites), frame(spark, points).repartition(3)
    assert ids(index_search.search(df, sites)) == want
    assert ids(index_search.search(df, sites, mode="tiles", tile_side=wide / 5)) == want
    for mode in ("broadcast", "tree", "blocks", "one"):
        assert ids(index_search.search(df, sites, mode=mode)) == want, mode
    assert ids(index_search.search(df, sites, key="all_sites")) == ids(baselines.branch_and_bound(df, sites)) == ids(baselines.exhaustive(df, sites)) == want
    assert ids(index_search.search(df, sites, cells=cells.build(df, per_tile=20), cell_rule="always")) == want
    assert ids(cell_search.search(df, cells.build(df, per_tile=20), sites)) == want
    x, y = (np.array([p[k] for p in points]) for k in (1, 2))
    for method in trace.METHODS:
        assert set(trace.run(trace.Index.of(x, y), sites, method)["result"]) == want


def test_tiled_store(spark, tmp_path, monkeypatch):
    rng = random.Random(1)
    points = [(i, rng.randint(0, 5000), rng.randint(0, 5000)) for i in range(3000)]
    sites = [(2500, 2500), (2600, 2450), (2550, 2620), (2555, 2520)]
    want, store, logs = truth(points, sites), tiles.write(frame(spark, points), str(tmp_path / "t"), 50), {}
    for name, options in metrics.METHODS.items():
        logs[name] = {}
        assert ids(index_search.search_tiled(store, sites, logs[name], first_wave=2, growth=2, **options)) == want, name
    assert logs["index"]["tiles_read"] < logs["index"]["tiles"] / 2 and logs["index"]["tiles_read"] <= logs["branch_and_bound"]["tiles_read"] < logs["branch_and_bound"]["tiles"]
    assert logs["index"]["pair_checks"] < logs["branch_and_bound"]["pair_checks"] and logs["index"]["results"] == len(want)
    waves = [ids(d) for d in index_search.search_iter(store, sites, 4)]
    assert set().union(*waves) == want and sum(map(len, waves)) == len(want)
    monkeypatch.setattr(merge, "ONE_TASK_ROWS", 2)  # results stay in the cluster
    assert ids(index_search.search_tiled(store, sites, first_wave=2)) == want
    monkeypatch.setattr(tiles, "SMALL_TILES", 5)  # and so does the list of rectangles
    for name, options in metrics.METHODS.items():
        log = {}
        large = tiles.Tiling(store.path, store.summary, store.levels)
        assert ids(index_search.search_tiled(large, sites, log, first_wave=4, **options)) == want and log["tiles_read"] < log["tiles"], name
    order = sorted(want, key=lambda i: (sum(((points[i][1] - a) ** 2 + (points[i][2] - b) ** 2) ** 0.5 for a, b in convex_hull(sites)), i))
    log = {}
    assert [r.id for r in index_search.top_ranked_tiled(store, sites, 3, log).collect()] == order[:3]
    empty = tiles.write(frame(spark, []), str(tmp_path / "e"), 50)
    assert index_search.search_tiled(empty, sites).count() == 0
    rows = metrics.report(metrics.measures(store, [sites])).collect()
    assert {r.method for r in rows} == {*metrics.METHODS, None}


def test_scan_and_kernels_share_no_single_task(spark):
    """Between the kernel of the partitions and the last one lies an exchange, so the scan keeps its width."""
    df = spark.range(0, 4000, 1, 6).selectExpr("id", "id * 7919 % 1009 as x", "id * 104729 % 997 as y")
    plan = index_search.search(df, [(500, 500), (600, 520), (540, 700)], mode="tree")._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" in plan.split("MapInArrow")[1] and "Coalesce" not in plan
    for algo in ("bnl", "nn", "index", "dnc"):
        plan = general.skyline(df, {"x": "min", "y": "min"}, algo)._jdf.queryExecution().executedPlan().toString()
        assert "Exchange" in plan.split("MapInArrow")[1] and "Coalesce" not in plan, algo
    seen = df.select(F.spark_partition_id().alias("p")).distinct().count()
    assert seen == 6


def test_merge_modes_follow_the_measured_size(spark, monkeypatch):
    points = [(i, i, 400 - i) for i in range(400)]  # a line between two sites: nothing dominates anything
    df, sites = frame(spark, points).repartition(4), [(0, 0), (800, 800), (0, 800)]
    want = truth(points, sites)
    for rows, size in ((10_000, 1 << 20), (5, 1 << 20), (5, 10)):
        monkeypatch.setattr(merge, "ONE_TASK_ROWS", rows)
        monkeypatch.setattr(merge, "BROADCAST_BYTES", size)
        monkeypatch.setattr(merge, "BLOCK_ROWS", 70)
        log = {}
        assert ids(index_search.search(df, sites, log=log)) == want and log["survivors"] == len(want)
        assert ids(index_search.search(df, sites, use_box=False)) == want
    assert ids(baselines.exhaustive(df, sites)) == want


def test_sure_rows_are_rivals_only():
    rng = np.random.default_rng(3)
    v = rng.integers(0, 40, (900, 3))
    best = np.array([not ((v <= r).all(1) & (v < r).any(1)).any() for r in v])
    plain, checked = merge.nondominated_mask(v, 0), merge.nondominated_mask(v, 0, sure=best)
    assert (plain[0] == best).all() and (checked[0] == best).all() and checked[1] < plain[1]
    by_key = merge.nondominated_mask(v, 0, key=v.max(axis=1) + v.sum(axis=1) / 1000.0)
    assert (by_key[0] == best).all()


def test_pushed_ranges_lose_nothing(spark):
    box = (3000.5, 4100.25, 2000.75, 3999.5)
    for view in ("pts_orders", "pts_lineitem", "pts_customer", "pts_part", "pts_events", "pts_supplier"):
        whole = io.points(spark, "/root/testdata/sf0.001", view).where(F.col("x").between(*box[:2]) & F.col("y").between(*box[2:]))
        cut_ = io.points_in(spark, "/root/testdata/sf0.001", view, box)
        assert cut_.count() == whole.count()
    spark.conf.set("spark.sql.maxMetadataStringLength", "4000")
    scan = io.points_in(spark, "/root/testdata/sf0.001", "pts_orders", box)._jdf.queryExecution().executedPlan().toString()
    assert "GreaterThanOrEqual(o_totalprice" in scan and "GreaterThanOrEqual(o_orderdate" in scan


def test_mixed(spark):
    rng = random.Random(5)
    for _ in range(2):
        points = [(i, rng.randint(0, 20), rng.randint(0, 20), rng.randint(0, 4)) for i in range(120)]
        sites = [(3, 3), (12, 5), (8, 14)]
        assert ids(mixed.search(frame(spark, points, ", a long"), sites, {"a": "min"})) == truth(points, sites)
    lemma = [(1, 1, 1, 5), (2, 50, 50, 1)]
    assert ids(mixed.search(frame(spark, lemma, ", a long"), [(0, 0), (4, 0), (0, 4)], {"a": "min"})) == {1, 2}


def test_moving(spark):
    rng = random.Random(2)
    points = [(i, rng.randint(0, 300), rng.randint(0, 300)) for i in range(200)]
    df = frame(spark, points).persist()
    sites = {0: (100, 100), 1: (180, 110), 2: (140, 190), 3: (150, 120)}
    state = moving.State(sites, index_search.search(df, list(sites.values())))
    for who, to in [(3, (152, 121)), (0, (80, 90)), (1, (160, 120)), (2, (120, 210)), (3, (220, 150))]:
        log = {}
        state = moving.update(state, {who: to}, df, log=log)
        state.result = state.result.checkpoint()
        assert ids(state.result) == truth(points, list(state.sites.values())), log
    assert moving.classify(convex_hull([(0, 0), (4, 0), (0, 4)]), convex_hull([(0, 0), (4, 0), (0, 4), (1, 1)]))[0] == "NOP"


def test_upkeep_rules_and_patterns(spark, monkeypatch):
    rng = random.Random(12)
    points = [(i, rng.randint(0, 300), rng.randint(0, 300)) for i in range(150)]
    df, now = frame(spark, points), {0: (100, 100), 1: (180, 110), 2: (140, 190), 3: (150, 120)}
    moves = [(3, (152, 121)), (0, (90, 95)), (1, (170, 112)), (3, (240, 160)), (0, (140, 130))]
    for rows, rule in ((20_000, "chain"), (20_000, "pattern"), (1, "chain")):  # 1: answers stay tables of the cluster
        monkeypatch.setattr(moving, "SMALL_ROWS", rows)
        log = []
        state = moving.replay(df, now, moves, rule=rule, log=log)
        assert ids(state.result) == truth(points, list((now | dict(moves)).values())) and state.version == len(moves)
        assert [e["size"] for e in log] and {"NOP"} <= {e["action"] for e in log}
        assert ("PATCH" in {e["action"] for e in log}) == (rule == "chain") or "f" not in {e["pattern"] for e in log}
    square = [(0, 0), (10, 0), (10, 10), (0, 10)]
    assert moving.classify(convex_hull(square), convex_hull([*square[:3], (-4, 14)]), (0, 10), (-4, 14)) == ("PATCH_GROW", "II")
    assert moving.classify(convex_hull(square), convex_hull([*square[:3], (2, 8)]), (0, 10), (2, 8)) == ("PATCH_SHRINK", "III")
    assert moving.classify(convex_hull(square), convex_hull([*square[:3], (-4, 9)]), (0, 10), (-4, 9))[0] == "PATCH_SHIFT"
    found = workloads.action_shares([(0, 0), (100, 0), (50, 90)], workloads.walk([(0, 0), (100, 0), (50, 90)], 300, 4))
    assert found.get("REBUILD", 0) == 0  # three sites never need a search anew


def test_affected_rows_agree(spark):
    rng = random.Random(21)
    points = [(i, rng.randint(0, 30), rng.randint(0, 30)) for i in range(300)]
    df = frame(spark, points)
    for _ in range(6):
        old, new = (convex_hull([(rng.randint(5, 25), rng.randint(5, 25)) for _ in range(5)]) for _ in range(2))
        if len(old) < 3 or len(new) < 3:
            continue
        x, y = (np.array([p[k] for p in points]) for k in (1, 2))
        here = {points[i][0] for i in np.flatnonzero(visible.affected_rows(old, new, x, y))}
        there = ids(df.where(visible.affected(old, new, F.col("x"), F.col("y"))))
        assert here == there


def test_cells_meet_hull():
    ring = np.array([(0, 0), (10, 0), (10, 4)], float)
    cells_ = [[(-5, -5), (-1, -5), (-1, 9), (-5, 9)], [(4, 1), (6, 1), (6, 2), (4, 2)], [(-9, -9), (30, -9), (30, 30), (-9, 30)], [(0, 0), (0, 5), (-5, 5)], [(9, 3), (20, 3), (20, 20)]]
    assert cells.cells_meet_hull(cells_, ring).tolist() == [False, True, True, False, True]


def test_nesting_never_inserts_or_deletes(spark):
    rng = random.Random(8)
    points = [(i, rng.randint(0, 100), rng.randint(0, 100)) for i in range(150)]
    old, new = [(20, 20), (80, 20), (50, 80)], [(30, 30), (70, 30), (50, 60)]
    assert moving.nesting(convex_hull(old), convex_hull(new)) == "shrink"
    assert truth(points, new) <= truth(points, old)


def test_more_sites_never_lose_results():
    rng = random.Random(14)
    for _ in range(40):
        points = [(i, rng.randint(0, 15), rng.randint(0, 15)) for i in range(60)]
        sites = [(rng.randint(0, 15), rng.randint(0, 15)) for _ in range(5)]
        vector = lambda p, some: tuple((p[1] - a) ** 2 + (p[2] - b) ** 2 for a, b in some)
        few = truth(points, sites[:3])
        unique = {i for i in few if all(vector(points[i], sites[:3]) != vector(q, sites[:3]) or q[1:] == points[i][1:] for q in points)}
        assert unique <= truth(points, sites)  # a result that ties with no other place stays one


def test_regions_and_bisectors(spark):
    rng = random.Random(15)
    sites, p = convex_hull([(3, 4), (12, 5), (7, 13)]), (9, 16)
    points = [(i, rng.randint(0, 20), rng.randint(0, 20)) for i in range(300)]
    df = frame(spark, points)
    d = lambda a, s: (a[0] - s[0]) ** 2 + (a[1] - s[1]) ** 2
    want_in = {i for i, x, y in points if all(d((x, y), s) <= d(p, s) for s in sites)}
    want_out = {i for i, x, y in points if all(d((x, y), s) >= d(p, s) for s in sites)}
    assert ids(df.where(geometry.in_dominator_region(p, sites, F.col("x"), F.col("y")))) == want_in
    assert ids(df.where(geometry.in_dominance_region(p, sites, F.col("x"), F.col("y")))) == want_out
    beats = {i for i, x, y in points if all(d((x, y), s) <= d(p, s) for s in sites) and any(d((x, y), s) < d(p, s) for s in sites)}
    assert ids(df.where(geometry.same_side((F.lit(p[0]), F.lit(p[1])), (F.col("x"), F.col("y")), sites))) == beats


def test_other_metrics_and_dimensions(spark):
    rng = random.Random(16)
    places = [(i, rng.randint(-170, 170), rng.randint(-80, 80)) for i in range(120)]
    sites = [(10, 50), (20, 40), (5, 45)]

    def hav(a, b):
        (x, y), (u, v) = a, b
        r = math.radians
        return math.sin(r((y - v) / 2)) ** 2 + math.cos(r(y)) * math.cos(r(v)) * math.sin(r((x - u) / 2)) ** 2

    for metric, far in (("haversine", hav), ("linf", lambda a, b: max(abs(a[0] - b[0]), abs(a[1] - b[1]))), ("l1", lambda a, b: abs(a[0] - b[0]) + abs(a[1] - b[1]))):
        v = {i: [far((x, y), s) for s in sites] for i, x, y in places}
        want = {i for i in v if not any(all(a <= b for a, b in zip(w, v[i])) and w != v[i] for w in v.values())}
        assert ids(index_search.search(frame(spark, places), sites, metric=metric)) == want, metric
    cube = [tuple(rng.randint(0, 9) for _ in range(3)) for _ in range(40)]
    kept = extreme_points(cube)
    weights = [tuple(rng.uniform(-1, 1) for _ in range(3)) for _ in range(200)]
    assert set(kept) <= set(cube) and all(max(cube, key=lambda c: sum(a * b for a, b in zip(c, w))) in kept for w in weights)


def test_watermark_drops_late_reports(spark, tmp_path):
    from distsky.streaming import moves as stream

    rows = [[(1, "2024-01-01 10:10:00"), (2, "2024-01-01 12:30:00")], [(3, "2024-01-01 10:20:00"), (4, "2024-01-01 13:40:00")], [(5, "2024-01-01 10:30:00"), (6, "2024-01-01 16:00:00")]]
    for some in rows:
        spark.createDataFrame(some, "id long, t string").selectExpr("id", "to_timestamp(t) as ts", "1L as user_id", "id as x", "id as y").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    schema = spark.read.parquet(str(tmp_path / "in")).schema
    source = io.location_stream(spark, str(tmp_path / "in"), schema)
    stream.windows(source, watermark="10 minutes").writeStream.outputMode("append").format("parquet").option("path", str(tmp_path / "out")).option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start().awaitTermination()
    found = {str(r.start): r.reports for r in spark.read.parquet(str(tmp_path / "out")).collect()}
    assert found["2024-01-01 10:00:00"] == 2  # of three reports, the one that came after its window was closed is not counted


def test_labels_and_chains(spark):
    old = convex_hull([(0, 0), (10, 0), (5, 10)])
    new = convex_hull([(0, 0), (10, 0), (6, 14)])
    df = frame(spark, [(1, 5, 5), (2, 6, 13), (3, 5, -5), (4, -5, 8)])
    rows = {r.id: r for r in df.select("id", visible.region_label(old, new, (5, 10), (6, 14), F.col("x"), F.col("y")).alias("l"), visible.affected(old, new, F.col("x"), F.col("y")).alias("a")).collect()}
    assert rows[1].l == "keep" and rows[2].l == "++" and rows[3].l == "untouched" and not rows[3].a and rows[2].a


def test_hulls():
    rng = random.Random(4)
    for _ in range(50):
        s = [(rng.randint(0, 9), rng.randint(0, 9)) for _ in range(rng.randint(1, 12))]
        assert convex_hull(s) == sweep_hull(s)
    assert reduce_sites([(0, 0), (1, 1), (2, 2)]) == [(0, 0), (2, 2)]


def test_kernel_does_not_depend_on_order():
    rng = np.random.default_rng(0)
    v = rng.integers(0, 6, (700, 3))
    want = [not ((v <= r).all(1) & (v < r).any(1)).any() for r in v]
    assert merge.nondominated_mask(v, 3)[0].tolist() == want


def test_empty_and_boxes(spark):
    empty = spark.createDataFrame([], "id long, x long, y long")
    assert index_search.search(empty, [(0, 0), (1, 5), (4, 4)]).count() == 0
    assert seeds.search_box(empty, [(0, 0)]) is None
    df = frame(spark, [(1, 1, 1), (2, 9, 9)])
    assert [r.id for r in seeds.aggregate_nn(df, [(0, 0), (2, 2)], "max", 1).collect()] == [1]
    assert ids(df.where(geometry.in_dominator_region((9, 9), [(0, 0)], F.col("x"), F.col("y")))) == {1, 2}


def test_workload_shapes():
    sites = workloads.random_sites((0, 1000, 0, 1000), 6, 0.003, 1)
    assert len(sites) == 6 and len(set(sites)) == 6
    shares = workloads.action_shares(sites, workloads.walk(sites, 300, 2))
    assert abs(sum(shares.values()) - 1) < 1e-9


def test_stream(spark, tmp_path):
    from distsky.streaming import moves as stream

    rows = [(i, f"2024-01-01 {i:02d}:00:00", i % 3, 100 + 7 * i, 100 + (i * i) % 50) for i in range(12)]
    reports = spark.createDataFrame(rows, "id long, t string, user_id long, x long, y long").withColumn("ts", F.to_timestamp("t")).drop("t")
    for k in range(3):
        reports.where((F.col("id") >= 4 * k) & (F.col("id") < 4 * k + 4)).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    rng = random.Random(3)
    points = [(i, rng.randint(0, 300), rng.randint(0, 300)) for i in range(100)]
    upkeep = stream.Upkeep(frame(spark, points).persist(), [0, 1, 2])
    source = spark.readStream.schema(reports.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    stream.run(source, upkeep, str(tmp_path / "c")).awaitTermination()
    last = {r[2]: (r[3], r[4]) for r in rows}
    assert ids(upkeep.state.result) == truth(points, list(last.values()))
    keyed = stream.Upkeep(frame(spark, points), [0, 1, 2], path=str(tmp_path / "state"))
    stream.run(source, keyed, str(tmp_path / "k"), keyed=True).awaitTermination()
    assert ids(keyed.state.result) == truth(points, list(last.values()))
    again = stream.Upkeep(frame(spark, points), [0, 1, 2], path=str(tmp_path / "state"))  # after a loss of the driver
    assert again.done == keyed.done and again.state.sites == keyed.state.sites and again.state.version == keyed.state.version and again.actions == keyed.actions
    assert ids(again.state.result) == ids(keyed.state.result)
    again(reports.where("id = 11").withColumn("x", F.lit(5)).withColumn("ts", F.col("ts") + F.expr("INTERVAL 1 DAY")), again.done + 1)
    assert ids(again.state.result) == truth(points, list((last | {2: (5, last[2][1])}).values()))
    done = upkeep.state.version
    upkeep(reports, upkeep.done)  # a batch that was published already
    assert upkeep.state.version == done


def test_sql_function(spark):
    from distsky.plans import sql

    sql.register(spark)
    points = [(i, (i * 37) % 50, (i * 91) % 50) for i in range(60)]
    frame(spark, points).createOrReplaceTempView("pts")
    found = spark.sql("SELECT * FROM distance_skyline(TABLE(pts) WITH SINGLE PARTITION, '[[10, 10], [30, 12], [20, 30]]')")
    sites = [(10, 10), (30, 12), (20, 30)]
    assert ids(found) == truth(points, sites) == ids(spark.sql(sql.skyline_sql("pts", sites)))


def test_all_of_lineitem(spark, tmp_path):
    from distsky.plans import catalogue

    rng = random.Random(6)
    rows = [(i, 1 + i % 7, float(rng.randint(20, 32)), rng.randint(32_000, 41_000) + 0.5, rng.randint(0, 10) / 100, rng.randint(0, 8) / 100) for i in range(400)]
    spark.createDataFrame(rows, "l_orderkey long, l_linenumber int, l_quantity double, l_extendedprice double, l_discount double, l_tax double").write.parquet(str(tmp_path / "lineitem.parquet"))
    points = [(i, int(q * 200), int(p / 10), -round(100 * a), round(100 * t)) for i, _, q, p, a, t in rows]
    sites = workloads.SITES["q_lineitem_4"]
    for name, plain in (("dsky_lineitem_all", True), ("mixed_lineitem_all", False)):
        want = truth([p[:3] for p in points] if plain else points, sites)
        assert any(rows[i][1] > 1 for i in want)
        found = catalogue.QUERIES[name](spark, str(tmp_path)).collect()
        assert sorted(map(tuple, found)) == sorted(points[i][1:3] if plain else (*points[i][1:3], -points[i][3], points[i][4]) for i in want)
        assert name not in catalogue.ORACLES


def test_moves_to_the_end_of_the_table(spark, tmp_path):
    from distsky.plans import catalogue

    rng = random.Random(9)
    events = [(i, f"2024-01-{1 + i // 4:02d} {6 * (i % 4):02d}:00:00", rng.randint(1, 7), float(rng.randint(100, 400)), f'{{"k": {rng.randint(10, 90)}}}') for i in range(48)]
    orders = [(i, f"{rng.randint(1996, 2000)}-06-01 00:00:00", float(rng.randint(100_000, 500_000)), "p") for i in range(150)]
    spark.createDataFrame(events, "event_id long, t string, user_id long, value double, props string").selectExpr("event_id", "to_timestamp(t) as ts", "user_id", "value", "props", "'view' as event_type").write.parquet(str(tmp_path / "events.parquet"))
    spark.createDataFrame(orders, "o_orderkey long, t string, o_totalprice double, o_orderpriority string").withColumn("o_orderdate", F.to_timestamp("t")).write.parquet(str(tmp_path / "orders.parquet"))
    reports = sorted(io.points(spark, str(tmp_path), "pts_events").collect(), key=lambda r: (r.ts, r.id))
    last = {r.user_id: (r.x, r.y) for r in reports if r.user_id in sorted({r.user_id for r in reports})[:5]}
    points = [(r.id, r.x, r.y) for r in io.points(spark, str(tmp_path), "pts_orders").collect()]
    assert ids(catalogue.QUERIES["moving_events_final"](spark, str(tmp_path))) == truth(points, list(last.values()))


def test_days_come_from_one_scan(spark):
    from distsky.streaming import moves as stream

    rng = random.Random(15)
    rows = [(i, f"2024-01-{1 + i // 5:02d} {4 * (i % 5):02d}:00:00", rng.randint(0, 3), rng.randint(0, 300), rng.randint(0, 300)) for i in range(40)]
    reports = spark.createDataFrame(rows, "id long, t string, user_id long, x long, y long").withColumn("ts", F.to_timestamp("t")).drop("t")
    points = [(i, rng.randint(0, 300), rng.randint(0, 300)) for i in range(200)]
    group, day = [0, 1, 2], F.to_date("ts").alias("day")
    batches, taken = stream.Upkeep(frame(spark, points), group), stream.Upkeep(frame(spark, points), group)
    for k, row in enumerate(reports.select(day).distinct().orderBy("day").collect()):
        batches(reports.where(F.to_date("ts") == F.lit(row.day)), k)
    found: dict = {}
    for row in stream.newest(reports.where(F.col("user_id").isin(group)), day).collect():
        found.setdefault(row.day, []).append(row)
    for k, at in enumerate(sorted(found)):
        taken.take(found[at], k)
    last = {r[2]: (r[3], r[4]) for r in rows if r[2] in group}
    assert ids(taken.state.result) == ids(batches.state.result) == truth(points, list(last.values()))
    assert (taken.state.sites, taken.state.version, taken.actions, taken.late) == (batches.state.sites, batches.state.version, batches.actions, batches.late)
    taken.take(found[max(found)], taken.done)  # published already
    assert taken.late == 0


def test_upkeep_by_places_agrees_when_too_many_survive(spark, monkeypatch):
    rng = random.Random(16)
    points = [(i, rng.randint(0, 200), rng.randint(0, 200)) for i in range(400)] + [(400, None, 4)]
    places = moving.Places(frame(spark, points))
    old, new = convex_hull([(60, 60), (120, 70), (90, 130)]), convex_hull([(60, 60), (140, 90), (90, 130)])
    plain = [p for p in points if p[1] is not None]
    known = places.answer(old)
    moved = places.answer(new, old, known)
    assert ids(places.rows(known)) == truth(plain, old) and ids(places.rows(moved)) == truth(plain, new)
    monkeypatch.setattr(places, "each", 1)
    assert places.answer(new) is None  # the caller searches in the cluster then


def test_places_inside_the_hull_need_not_meet(spark, monkeypatch):
    rng = random.Random(23)
    points = [(i, rng.randint(0, 90), rng.randint(0, 90)) for i in range(12_000)] + [(12_000, None, 4)]
    places = moving.Places(frame(spark, points))
    hulls = [convex_hull(s) for s in ([(10, 12), (80, 20), (40, 85)], [(10, 12), (80, 20), (40, 85), (5, 70)], [(20, 12), (70, 24), (40, 75)], [(60, 60), (88, 30), (85, 85)], [(30, 30), (60, 61)])]
    monkeypatch.setattr(places, "each", 300)  # each task has more inside
    known = None
    for k, new in enumerate(hulls):
        old = hulls[k - 1] if k and min(len(new), len(hulls[k - 1])) > 2 else None
        known = places.answer(new, old, known, bool(old) and moving.nesting(old, new) == "shrink")
        vectors = np.array([[(x - a) ** 2 + (y - b) ** 2 for a, b in new] for _, x, y in points[:-1]])
        assert ids(places.rows(known)) == set(np.flatnonzero(merge.nondominated_mask(vectors, len(new))[0])), k


def test_exhaustive_sends_no_copies(spark, monkeypatch):
    rng = random.Random(12)
    places = [(rng.randint(0, 60), rng.randint(0, 60)) for _ in range(120)]
    points = [(i, *places[i % 120]) for i in range(600)] + [(600, None, 3), (601, None, 3)]
    sites = [(20, 20), (40, 25), (30, 45)]
    want = truth(points[:600], sites) | {600, 601}  # as in SQL, no comparison with an unknown place holds
    monkeypatch.setattr(merge, "ROUND_BYTES", 1024, raising=False)
    monkeypatch.setattr(merge, "BLOCK_ROWS", 20)
    found = baselines.exhaustive(frame(spark, points), sites)
    assert ids(found) == want
    assert "Generate" not in found._jdf.queryExecution().toString()  # no row is copied to every block


def test_large_workloads_stay_off_the_driver(spark, monkeypatch):
    rng = random.Random(14)
    points = [(i, rng.randint(0, 500), rng.randint(0, 500)) for i in range(300)]
    points += [(300 + i, *p[1:]) for i, p in enumerate(points[:200])] + [(500, None, 7)]
    df, settings, extent = frame(spark, points), [(3, 0.05), (6, 0.1)], (0, 500, 0, 500)
    want = {n: sum(len(truth(points[:500], workloads.random_sites(extent, n, share, 1, rep))) for rep in range(2)) / 2 for n, share in settings}
    whole = workloads.compare(df, extent, settings, 2)
    assert len(whole) == 2 * len(trace.METHODS) and all(r["results"] == want[r["n"]] for r in whole)
    monkeypatch.setattr(workloads, "TRACE_ROWS", 100)
    monkeypatch.setattr(type(df), "toArrow", lambda self: pytest.fail("rows of the table on the driver"))
    boxes = workloads.compare(df, extent, settings, 2)
    assert all(r["results"] == want[r["n"]] for r in boxes)


def test_parts_of_a_workload_share_the_passes(spark, monkeypatch):
    rng = random.Random(17)
    spots = [(rng.randint(0, 500), rng.randint(0, 500)) for _ in range(150)]
    df, extent = frame(spark, [(i, *spots[i * i % 150]) for i in range(300)] + [(300, None, 7)]), (0, 500, 0, 500)
    conditions = {"none": F.col("id") < 0, "few": F.col("id") < 90, "all": F.lit(True)}
    plain = lambda rows: [{k: v for k, v in r.items() if k != "ms"} for r in rows]
    for most in (workloads.TRACE_ROWS, 100, 50):  # all whole, one in boxes, both in boxes
        monkeypatch.setattr(workloads, "TRACE_ROWS", most)
        found = workloads.compare_parts(df, conditions, extent, [(5, 0.1)], 2)
        assert list(found) == list(conditions) and all("results" not in r for r in found["none"])
        for name in ("few", "all"):
            assert plain(found[name]) == plain(workloads.compare(df.where(conditions[name]), extent, [(5, 0.1)], 2)), (most, name)


def test_counts_of_a_workload_are_those_of_the_whole_index(spark, monkeypatch):
    rng = random.Random(24)
    points = [(i, int(rng.gauss(2_000, 700)), rng.randint(0, 4_000)) for i in range(9_000)]
    points += [(9_000 + i, *p[1:]) for i, p in enumerate(points[:3_000])] + [(12_000, None, 7)]
    df, settings, extent = frame(spark, points), [(2, 0.003), (6, 0.02)], (0, 4_000, 0, 4_000)
    conditions = {"half": F.col("id") % 2 == 0, "all": F.lit(True)}
    x, y = np.array([p[1:] for p in df.collect() if p[1] is not None]).T
    which = {"half": np.array([p[0] % 2 == 0 for p in df.collect() if p[1] is not None]), "all": np.ones(len(x), bool)}
    for most in (workloads.TRACE_ROWS, 1_000):
        monkeypatch.setattr(workloads, "TRACE_ROWS", most)
        found = workloads.compare_parts(df, conditions, extent, settings, 2)
        for name, some in which.items():
            index = trace.Index.of(x[some], y[some])
            for r in found[name]:
                runs = [trace.run(index, workloads.random_sites(extent, r["n"], r["share"], 1, rep), r["method"]) for rep in range(2)]
                for what in ("entry_checks", "pair_checks", "nodes", "visited", "results", "distances"):
                    assert r[what] == sum(f[what] for f in runs) / 2, (most, name, r, what)


def test_a_part_of_the_cell_graph_says_what_it_lacks():
    x, y = np.random.default_rng(25).integers(0, 1_000, (2, 3_000))
    sites, box = [(400, 420), (520, 450), (470, 560)], (380, 540, 400, 580)
    whole = trace.run(trace.Index.of(x, y), sites, "cell_graph")
    for margin, lacks in ((0, True), (200, False), (2_000, False)):
        known = (box[0] - margin, box[1] + margin, box[2] - margin, box[3] + margin)
        some = (x >= known[0]) & (x <= known[1]) & (y >= known[2]) & (y <= known[3])
        index = trace.Index.of(x[some], y[some])
        index.known, index.extent = known, (x.min(), x.max(), y.min(), y.max())
        if lacks:
            with pytest.raises(trace.Short):
                trace.run(index, sites, "cell_graph")
        else:
            found = trace.run(index, sites, "cell_graph")
            assert {k: v for k, v in found.items() if k != "result"} == {k: v for k, v in whole.items() if k != "result"}


def test_copies_count_as_before():
    x, y = np.random.default_rng(18).integers(0, 60, (2, 400))
    sites = [(20, 20), (40, 25), (30, 45)]
    index = trace.Index.of(np.tile(x, 40), np.tile(y, 40))
    for method in ("branch_and_bound", "index"):
        r = trace._Run(index, sites, sites, convex_hull(sites), method == "index", method == "index")
        calls, plain = [], r.beaten
        r.beaten = lambda least, known=0, calls=calls, plain=plain: (calls.append(len(least)), plain(least, known))[1]
        trace._tree(r)
        found = trace.run(index, sites, method)
        assert found["pair_checks"] == r.count["pair_checks"] and found["entry_checks"] == r.count["entry_checks"] > sum(calls)
        assert len(calls) < r.count["visited"]  # copies are not compared again


def test_cell_neighbours_look_at_places_nearby(monkeypatch):
    rng = np.random.default_rng(5)
    x, y = rng.integers(0, 2_000, (2, 4_000))
    index, seen = trace.Index.of(np.tile(x, 200), np.tile(y, 200)), []
    plain = cells.cell_of
    monkeypatch.setattr(cells, "cell_of", lambda x, y, rivals, *more: (seen.append(len(rivals)), plain(x, y, rivals, *more))[1])
    found = trace.run(index, [(900, 900), (1100, 950), (1000, 1100)], "cell_graph")
    v = np.stack([(index.x - a) ** 2 + (index.y - b) ** 2 for a, b in [(900, 900), (1100, 950), (1000, 1100)]], axis=1)
    assert found["result"] == np.flatnonzero(merge.nondominated_mask(v, 3)[0]).tolist()
    assert max(seen) < 1_000  # copies are no rivals, however many there are


def test_actions_follow_the_reports(spark, tmp_path):
    from distsky.plans import catalogue

    rng = random.Random(21)
    events = [(i, f"2024-01-{1 + i // 12:02d} {2 * (i % 12):02d}:00:00", rng.randint(1, 5), float(rng.randint(100, 400)), f'{{"k": {rng.randint(10, 90)}}}') for i in range(120)]
    spark.createDataFrame(events, "event_id long, t string, user_id long, value double, props string").selectExpr("event_id", "to_timestamp(t) as ts", "user_id", "value", "props", "'view' as event_type").write.parquet(str(tmp_path / "events.parquet"))
    got = {(r.n, r.action): r.share for r in catalogue.QUERIES["moving_actions"](spark, str(tmp_path)).collect()}
    for n in (3, 4, 5):
        now, moves = {}, []
        for i, _, user, value, props in events:
            if user <= n:
                place = (int(props[6:-1]) * 100, int(value * 20))
                moves += [(user - 1, place)] if user in now else []
                now.setdefault(user, place)
        want = workloads.action_shares([now[u] for u in range(1, n + 1)], moves)
        assert {a: s for (k, a), s in got.items() if k == n} == pytest.approx(want)
    assert {k for k, _ in got} == {3, 4, 5}


def test_rows_of_a_workload_need_no_task(spark):
    from distsky.plans import catalogue

    rows = [{"method": "index", "n": 3, "share": 0.5, "results": 2.0, "nodes": 7}, {"method": "cell_graph", "n": 4, "share": 0.25}]
    for by, kind in (("n", "int"), ("share", "double")):
        found = catalogue._traced(spark, rows, (by,))
        want = spark.createDataFrame([(r["method"], r[by], *[float(r.get(c, 0)) for c in catalogue._COUNTS]) for r in rows], f"method string, {by} {kind}, " + ", ".join(f"{c} double" for c in catalogue._COUNTS))
        assert found.schema == want.schema and found.collect() == want.collect()
        assert "LocalTableScan" in found._jdf.queryExecution().executedPlan().toString()


def test_the_cell_graph_needs_no_tree():
    rng = np.random.default_rng(21)
    for most in (60, 90_000):  # as short and as long numbers
        x, y = rng.integers(-most, most, (2, 500))
        index = trace.Index.of(x, y)
        trace.run(index, [(0, 0), (20, 10), (5, 30)], "cell_graph")
        assert "tree" not in vars(index)
        assert index.places[0].tolist() == np.lexsort((y, x)).tolist()
        boxes, members = index.tree
        assert sorted(np.concatenate(members[0]).tolist()) == list(range(500)) and all(len(m) <= trace.FANOUT for level in members for m in level)
        assert all(b.tolist() == [x[m].min(), x[m].max(), y[m].min(), y[m].max()] for b, m in zip(boxes[0], members[0], strict=True))
        assert boxes[-1].tolist() == [[x.min(), x.max(), y.min(), y.max()]]


def test_search_boxes_of_parts_need_no_worker(spark, monkeypatch):
    rng = random.Random(22)
    places = spark.createDataFrame([(rng.randint(0, 900), rng.randint(0, 900), rng.randint(1, 7)) for _ in range(400)], "x long, y long, parts int")
    sites = [[(500, 400)], [(300, 200), (700, 650)], [(100, 100), (400, 120), (420, 380), (90, 300), (250, 250)], workloads.SITES["q_collinear"]]
    monkeypatch.setattr(type(places), "mapInArrow", lambda self, *_: pytest.fail("rows go through Python"))
    found = workloads._search_boxes(places, [2, 0], sites)
    assert list(found) == [(k, i) for k in (2, 0) for i in range(len(sites))]
    for (k, i), box in found.items():
        assert box == pytest.approx(seeds.search_box(places.where(F.col("parts").bitwiseAND(F.lit(1 << k)) != 0), convex_hull(sites[i])), abs=1e-6)
