"""The queries of the engine by name, and the SQL that DuckDB runs beside them."""

from __future__ import annotations

from collections.abc import Callable

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from distsky.functions import geometry, visible
from distsky.functions.hull import Point, convex_hull, distributed_hull
from distsky.operators import baselines, cell_search, cells, general, index_search, mixed, moving, seeds, vectors
from distsky.plans import metrics, sql, workloads
from distsky.sources import io, tiles
from distsky.streaming import moves as stream

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}
Q = workloads.SITES
HULL = convex_hull(Q["q_orders_4"])


def _query(name: str, oracle: str | None = None) -> Callable[[Query], Query]:
    def keep(f: Query) -> Query:
        QUERIES[name] = f
        if oracle:
            ORACLES[name] = oracle
        return f

    return keep


def _skyline(view: str, sites: list[Point], **more) -> str:  # noqa: ANN003
    return sql.skyline_sql(io.view_sql(view), sites, **more)


def _plain(df: DataFrame) -> DataFrame:
    return df.select("id", "x", "y")


_ORDERS = _skyline("pts_orders", Q["q_orders_4"])
def _cut_scan(spark: SparkSession, d: str, view: str):
    """The view cut to a box by ranges on its raw columns, for the second scan of a search."""
    return lambda box: io.points_in(spark, d, view, box)


_METHODS: dict[str, Callable[[DataFrame, list[Point]], DataFrame]] = {
    "bnb": baselines.branch_and_bound,
    "exhaustive": baselines.exhaustive,
    "index_allsites": lambda p, q: index_search.search(p, q, key="all_sites"),
    "index_maxkey": lambda p, q: index_search.search(p, q, key=lambda d: F.greatest(*d) + sum(d[1:], d[0])),
    "nobox": lambda p, q: index_search.search(p, q, use_box=False),
    "tree": lambda p, q: index_search.search(p, q, mode="tree"),
    "broadcast": lambda p, q: index_search.search(p, q, mode="broadcast"),
    "tiles": lambda p, q: index_search.search(p, q, mode="tiles", tile_side=200.0),
    "blocks": lambda p, q: index_search.search(p, q, mode="blocks"),
    "bnl": baselines.block_nested,
}
for _name, _find in _METHODS.items():  # the baselines also over the larger table
    for _view in ("pts_orders", "pts_customer")[0 if _name in ("bnb", "exhaustive") else 1 :]:
        _query(f"dsky_{_view[4:]}_{_name}", _skyline(_view, Q["q_orders_4"]))(lambda spark, d, f=_find, v=_view: _plain(f(io.points(spark, d, v), Q["q_orders_4"])))
for _view in ("pts_orders", "pts_customer"):
    _query(f"dsky_{_view[4:]}_index", _skyline(_view, Q["q_orders_4"]))(lambda spark, d, v=_view: _plain(index_search.search(io.points(spark, d, v), Q["q_orders_4"], narrow=_cut_scan(spark, d, v))))


def _store(spark: SparkSession, d: str, view: str = "pts_orders") -> tiles.Tiling:
    """The tiled store of a view, built at its first use."""
    return tiles.store_of(io.points(spark, d, view).select("id", "x", "y"), (d, view))


for _name, _options in metrics.METHODS.items():  # best-first over the store: variants and the baseline
    _query(f"dsky_orders_store_{_name}", _ORDERS)(lambda spark, d, o=_options: _plain(index_search.search_tiled(_store(spark, d), Q["q_orders_4"], **o)))


@_query("dsky_orders_store_progressive", _ORDERS)
def _progressive(spark: SparkSession, d: str) -> DataFrame:
    """What becomes final with each wave, put together."""
    parts = [_plain(p) for p in index_search.search_iter(_store(spark, d), Q["q_orders_4"], first_wave=4)]
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


@_query("dsky_orders_pushed", _ORDERS)
def _pushed(spark: SparkSession, d: str) -> DataFrame:
    """Seeds come from the store's nearest tiles, their box goes to the scan of the raw table as ranges on its columns."""
    store = _store(spark, d)
    near = index_search.surviving_tiles(store, HULL, None, []).orderBy("key", "tile").limit(8)
    box = seeds.search_box(store.scan(spark, near, None), HULL)
    return _plain(index_search.search(io.points_in(spark, d, "pts_orders", box) if box else io.points(spark, d, "pts_orders"), HULL))


def _cells(spark: SparkSession, d: str, view: str = "pts_orders") -> DataFrame:
    """The cell store of the whole view, built at its first use."""
    return cells.store_of(io.points(spark, d, view).select("id", "x", "y"), (d, view))


@_query("dsky_orders_cell", _ORDERS)
def _cell(spark: SparkSession, d: str) -> DataFrame:
    return _plain(cell_search.search(io.points(spark, d, "pts_orders"), _cells(spark, d), Q["q_orders_4"], narrow=_cut_scan(spark, d, "pts_orders")))


for _rule in ("always", "auto"):

    @_query(f"dsky_customer_cell_shortcut_{_rule}", _skyline("pts_customer", Q["q_orders_4"]))
    def _shortcut(spark: SparkSession, d: str, rule: str = _rule) -> DataFrame:
        return _plain(index_search.search(io.points(spark, d, "pts_customer"), Q["q_orders_4"], cells=_cells(spark, d, "pts_customer"), cell_rule=rule))


@_query("dsky_customer_cell_points", _skyline("pts_customer", Q["q_orders_4"]))
def _admit(spark: SparkSession, d: str) -> DataFrame:
    """Only locations inside the box are admitted, not cells that reach into it."""
    return _plain(cell_search.search(io.points(spark, d, "pts_customer"), _cells(spark, d, "pts_customer"), Q["q_orders_4"], admission="point"))


@_query("dsky_customer_near_result", _skyline("pts_customer", Q["q_orders_4"]))
def _near(spark: SparkSession, d: str) -> DataFrame:
    return _plain(cell_search.search(io.points(spark, d, "pts_customer"), _cells(spark, d, "pts_customer"), Q["q_orders_4"], expand="near_result"))


_FIRST = HULL[0]


@_query("cell_start", f"SELECT how, id FROM (SELECT min(id) AS id FROM {io.view_sql('pts_supplier')} WHERE (x - {_FIRST[0]}) * (x - {_FIRST[0]}) + (y - {_FIRST[1]}) * (y - {_FIRST[1]}) = (SELECT min((x - {_FIRST[0]}) * (x - {_FIRST[0]}) + (y - {_FIRST[1]}) * (y - {_FIRST[1]})) FROM {io.view_sql('pts_supplier')})), (VALUES ('index'), ('walk')) h(how)")
def _start(spark: SparkSession, d: str) -> DataFrame:
    """Where a graph search begins: by the index, and by a greedy walk along cell neighbours."""
    points, store = io.points(spark, d, "pts_supplier"), _cells(spark, d, "pts_supplier")
    return spark.createDataFrame([(how, cell_search.start(points, store, _FIRST, how)) for how in ("index", "walk")], "how string, id long")


for _name, _sites in {"two_sites": "q_two", "one_site": "q_one", "collinear": "q_collinear", "dup_sites": "q_dup"}.items():
    _query(f"dsky_customer_{_name}", _skyline("pts_customer", Q[_sites]))(lambda spark, d, q=Q[_sites]: _plain(index_search.search(io.points(spark, d, "pts_customer"), q)))
_query("dsky_events_ties", _skyline("pts_events", Q["q_events_4"]))(lambda spark, d: _plain(index_search.search(io.points(spark, d, "pts_events"), Q["q_events_4"])))
_PART_SITES = [(300, 400), (420, 380), (360, 520)]
_query("dsky_part_dups", _skyline("pts_part", _PART_SITES))(lambda spark, d: _plain(index_search.search(io.points(spark, d, "pts_part"), _PART_SITES)))
_FIRST_LINES = f"(SELECT * FROM {io.view_sql('pts_lineitem')} WHERE l_linenumber = 1)"
_query("dsky_lineitem_first", sql.skyline_sql(_FIRST_LINES, Q["q_lineitem_4"], "x, y"))(lambda spark, d: index_search.search(io.points(spark, d, "pts_lineitem").where("l_linenumber = 1"), Q["q_lineitem_4"]).select("x", "y"))
# all of the table, beyond what the SQL finishes on
_query("dsky_lineitem_all")(lambda spark, d: index_search.search(io.points(spark, d, "pts_lineitem"), Q["q_lineitem_4"]).select("x", "y"))
_L1 = _skyline("pts_orders", Q["q_orders_4"], metric="l1")
_query("dsky_l1_orders", _L1)(lambda spark, d: _plain(index_search.search(io.points(spark, d, "pts_orders"), Q["q_orders_4"], metric="l1")))


@_query("dsky_orders_top10", f"SELECT id, x, y FROM ({_ORDERS}) t ORDER BY (x - 4800) * (x - 4800) + (y - 5000) * (y - 5000), id LIMIT 10")
def _top(spark: SparkSession, d: str) -> DataFrame:
    return _plain(index_search.top_ranked(io.points(spark, d, "pts_orders"), Q["q_orders_4"], geometry.squared((4800, 5000), F.col("x"), F.col("y")), 10))


_HULL_SUM = " + ".join(f"sqrt((x - {s[0]}) * (x - {s[0]}) + (y - {s[1]}) * (y - {s[1]}))" for s in HULL)


@_query("dsky_orders_store_top10", f"SELECT id, x, y FROM ({_ORDERS}) t ORDER BY {_HULL_SUM}, id LIMIT 10")
def _top_store(spark: SparkSession, d: str) -> DataFrame:
    """The first ten in search order; the walk over the store stops when they are settled."""
    return _plain(index_search.top_ranked_tiled(_store(spark, d), Q["q_orders_4"], 10))


def _all_sites_sql(view: str, sites: str, where: str = "TRUE") -> str:
    """All rows of a view as sites, through their hull: an ordered pair is an edge if no site is right of it.  Sites strictly
    inside one of two rings of outermost sites are no vertices and are left out first."""
    q = io.view_sql(sites)

    def ring(name: str, u: str, v: str) -> str:
        ends = [f"(SELECT (x, y) FROM s ORDER BY {e}, x, y LIMIT 1)" for e in (u, v, f"-({u})", f"-({v})")]
        return f"{name} AS (SELECT {', '.join(f'{e} AS p{k}' for k, e in enumerate(ends))})"

    def strictly_in(name: str) -> str:
        sides = [f"(({name}.p{(k + 1) % 4}[1] - {name}.p{k}[1]) * (s.y - {name}.p{k}[2]) - ({name}.p{(k + 1) % 4}[2] - {name}.p{k}[2]) * (s.x - {name}.p{k}[1]) > 0)" for k in range(4)]
        return " AND ".join(sides)

    return f"""WITH s AS (SELECT DISTINCT x, y FROM {q} WHERE {where}),
{ring('e', 'x', 'y')}, {ring('f', 'x + y', 'y - x')},
k AS (SELECT s.x, s.y FROM s, e, f WHERE NOT ({strictly_in('e')}) AND NOT ({strictly_in('f')})),
h AS (SELECT DISTINCT a.x, a.y FROM k a JOIN k b ON (a.x, a.y) <> (b.x, b.y) WHERE NOT EXISTS (
  SELECT 1 FROM k c WHERE (b.x - a.x) * (c.y - a.y) - (b.y - a.y) * (c.x - a.x) < 0)),
p AS (SELECT id, x, y FROM {io.view_sql(view)}),
v AS (SELECT p.id, p.x, p.y, list((p.x - h.x) * (p.x - h.x) + (p.y - h.y) * (p.y - h.y) ORDER BY h.x, h.y) AS v FROM p, h GROUP BY ALL)
SELECT id, x, y FROM v a WHERE NOT EXISTS (SELECT 1 FROM v b WHERE a.v <> b.v AND list_bool_and([z[1] <= z[2] for z in list_zip(b.v, a.v)]))"""


@_query("dsky_customer_vs_suppliers", _all_sites_sql("pts_customer", "pts_supplier"))
def _many_sites(spark: SparkSession, d: str) -> DataFrame:
    return _plain(index_search.search(io.points(spark, d, "pts_customer"), io.points(spark, d, "pts_supplier")))


@_query("dsky_supplier_vs_customers", _all_sites_sql("pts_supplier", "pts_customer"))
def _more_sites(spark: SparkSession, d: str) -> DataFrame:
    return _plain(index_search.search(io.points(spark, d, "pts_supplier"), io.points(spark, d, "pts_customer")))


#: a square of 2.5 % of the plane, whose orders are the sites
_LOCAL = "x BETWEEN 4200 AND 5780 AND y BETWEEN 4200 AND 5780"


@_query("dsky_customer_vs_local_orders", _all_sites_sql("pts_customer", "pts_orders", _LOCAL))
def _local_sites(spark: SparkSession, d: str) -> DataFrame:
    """Many sites in a small area."""
    return _plain(index_search.search(io.points(spark, d, "pts_customer"), io.points(spark, d, "pts_orders").where(_LOCAL)))


def _by_segment_sql() -> str:
    d = lambda a, s: f"({a}.x - {s[0]}) * ({a}.x - {s[0]}) + ({a}.y - {s[1]}) * ({a}.y - {s[1]})"
    weak, strict = " AND ".join(f"{d('r', s)} <= {d('p', s)}" for s in HULL), " OR ".join(f"{d('r', s)} < {d('p', s)}" for s in HULL)
    v = io.view_sql("pts_customer")
    return f"SELECT id, x, y, c_mktsegment FROM {v} p WHERE NOT EXISTS (SELECT 1 FROM {v} r WHERE r.c_mktsegment = p.c_mktsegment AND {weak} AND ({strict}))"


@_query("dsky_customer_by_segment", _by_segment_sql())
def _lunch(spark: SparkSession, d: str) -> DataFrame:
    """Where a group at four places may meet, for each kind of place."""
    rows = io.points(spark, d, "pts_customer")
    for k, s in enumerate(HULL):
        rows = rows.withColumn(f"d{k}", geometry.squared(s, F.col("x"), F.col("y")))
    return general.skyline(rows, {f"d{k}": "min" for k in range(len(HULL))}, by=("c_mktsegment",)).select("id", "x", "y", "c_mktsegment")


_SUP = io.view_sql("pts_supplier")


@_query("hull_suppliers", f"WITH s AS (SELECT DISTINCT x, y FROM {_SUP}) SELECT DISTINCT a.x, a.y FROM s a JOIN s b ON (a.x, a.y) <> (b.x, b.y) WHERE NOT EXISTS (SELECT 1 FROM s c WHERE (b.x - a.x) * (c.y - a.y) - (b.y - a.y) * (c.x - a.x) < 0 OR ((b.x - a.x) * (c.y - a.y) - (b.y - a.y) * (c.x - a.x) = 0 AND (a.x - c.x) * (b.x - c.x) + (a.y - c.y) * (b.y - c.y) > 0))")
def _hull(spark: SparkSession, d: str) -> DataFrame:
    return spark.createDataFrame(distributed_hull(io.points(spark, d, "pts_supplier")), "x bigint, y bigint")


_PREFS = {"p_size": "min", "p_retailprice": "min"}
for _algo in ("sort", "dnc", "bnl", "nn", "index", "window", "pairs"):
    _query(f"skyline_part_{_algo}", sql.static_sql("part", _PREFS, "p_partkey, p_size, p_retailprice"))(lambda spark, d, a=_algo: general.skyline(io.load(spark, d, "part"), _PREFS, a).select("p_partkey", "p_size", "p_retailprice"))
_query("skyline_part_by_brand", sql.static_sql("part", _PREFS, "p_partkey, p_brand, p_size, p_retailprice", ("p_brand",)))(lambda spark, d: general.skyline(io.load(spark, d, "part"), _PREFS, "dnc", ("p_brand",)).select("p_partkey", "p_brand", "p_size", "p_retailprice"))
_query("skyline_part_by_brand_window", sql.static_sql("part", _PREFS, "p_partkey, p_brand, p_size, p_retailprice", ("p_brand",)))(lambda spark, d: general.skyline(io.load(spark, d, "part"), _PREFS, "window", ("p_brand",)).select("p_partkey", "p_brand", "p_size", "p_retailprice"))

_INSIDE = " AND ".join(f"(y - {a[1]}) * ({b[0] - a[0]}) - (x - {a[0]}) * ({b[1] - a[1]}) >= 0" for a, b in zip(HULL, HULL[1:] + HULL[:1], strict=True))
_query("interior_orders", f"SELECT id, x, y FROM {io.view_sql('pts_orders')} WHERE {_INSIDE}")(lambda spark, d: io.points(spark, d, "pts_orders").where(geometry.inside_hull(HULL, F.col("x"), F.col("y"))).select("id", "x", "y"))


def _near_sql() -> str:
    total = " + ".join(f"sqrt((x - {s[0]}) * (x - {s[0]}) + (y - {s[1]}) * (y - {s[1]}))" for s in HULL)
    return " UNION ALL ".join(f"SELECT * FROM (SELECT CAST({s[0]} AS BIGINT) AS qx, CAST({s[1]} AS BIGINT) AS qy, id, x, y FROM {io.view_sql('pts_orders')} ORDER BY (x - {s[0]}) * (x - {s[0]}) + (y - {s[1]}) * (y - {s[1]}), {total}, id LIMIT 1)" for s in HULL)


_query("nearest_seeds", _near_sql())(lambda spark, d: seeds.nearest(io.points(spark, d, "pts_orders"), HULL).select(F.col("qx").cast("long").alias("qx"), F.col("qy").cast("long").alias("qy"), "id", "x", "y"))
_query("definite_orders", f"SELECT id, x, y FROM {io.view_sql('pts_orders')} WHERE {_INSIDE} UNION SELECT id, x, y FROM ({_near_sql()})")(lambda spark, d: _plain(seeds.definite(io.points(spark, d, "pts_orders"), HULL)))


def _box_sql() -> str:
    r = {s: f"sqrt((x - {s[0]}) * (x - {s[0]}) + (y - {s[1]}) * (y - {s[1]}))" for s in HULL}
    ends = [("max", "least", 0, "-"), ("min", "greatest", 0, "+"), ("max", "least", 1, "-"), ("min", "greatest", 1, "+")]
    return f"SELECT {', '.join(f'CAST(floor({o}({i}({", ".join(f"{s[k]} {sign} {r[s]}" for s in HULL)})) * 100) AS BIGINT) AS {n}' for (o, i, k, sign), n in zip(ends, ('xlo', 'xhi', 'ylo', 'yhi'), strict=True))} FROM {io.view_sql('pts_orders')}"


@_query("search_box", _box_sql())
def _box(spark: SparkSession, d: str) -> DataFrame:
    reach = geometry.reach_box(HULL, F.col("x"), F.col("y"))
    return io.points(spark, d, "pts_orders").agg(*[F.floor(f(c) * 100).cast("long").alias(n) for f, c, n in zip((F.max, F.min, F.max, F.min), reach, ("xlo", "xhi", "ylo", "yhi"), strict=True)])


_FAR = ", ".join(f"(x - {s[0]}) * (x - {s[0]}) + (y - {s[1]}) * (y - {s[1]}) AS d{k}" for k, s in enumerate(HULL))


@_query("distance_columns", f"SELECT id, {_FAR} FROM {io.view_sql('pts_orders')}")
def _distances(spark: SparkSession, d: str) -> DataFrame:
    rows = geometry.with_distances(io.points(spark, d, "pts_orders"), HULL)
    return rows.select("id", *[F.col("dist")[k].alias(f"d{k}") for k in range(len(HULL))])


#: boxes about the suppliers, for the join of boxes with the points inside of them
_AROUND = "SELECT id AS bid, x - 150 AS xlo, x + 150 AS xhi, y - 150 AS ylo, y + 150 AS yhi FROM "


@_query("box_join", f"SELECT bid, id FROM ({_AROUND}{io.view_sql('pts_supplier')}) b JOIN {io.view_sql('pts_customer')} p ON p.x BETWEEN xlo AND xhi AND p.y BETWEEN ylo AND yhi")
def _box_join(spark: SparkSession, d: str) -> DataFrame:
    boxes = io.points(spark, d, "pts_supplier").selectExpr("id AS bid", "x - 150 AS xlo", "x + 150 AS xhi", "y - 150 AS ylo", "y + 150 AS yhi")
    return tiles.overlap_join(boxes, io.points(spark, d, "pts_customer").select("id", "x", "y"), 300.0).select("bid", "id")


_SUM = " + ".join(f"sqrt((x - {s[0]}) * (x - {s[0]}) + (y - {s[1]}) * (y - {s[1]}))" for s in HULL)
_query("aggregate_nn_topk", f"SELECT id, x, y FROM {io.view_sql('pts_orders')} ORDER BY {_SUM}, id LIMIT 5")(lambda spark, d: _plain(seeds.aggregate_nn(io.points(spark, d, "pts_orders"), HULL, "sum", 5)))
_MIXED = {"discount": "max", "tax": "min"}
_query("mixed_lineitem", sql.skyline_sql(_FIRST_LINES, Q["q_lineitem_4"], "x, y, discount, tax", _MIXED))(lambda spark, d: mixed.search(io.points(spark, d, "pts_lineitem").where("l_linenumber = 1"), Q["q_lineitem_4"], _MIXED).select("x", "y", "discount", "tax"))
_query("mixed_lineitem_all")(lambda spark, d: mixed.search(io.points(spark, d, "pts_lineitem"), Q["q_lineitem_4"], _MIXED).select("x", "y", "discount", "tax"))
_query("mixed_customer", _skyline("pts_customer", Q["q_orders_4"], columns="id, x, y, c_nationkey", attrs={"c_nationkey": "min"}))(lambda spark, d: mixed.search(io.points(spark, d, "pts_customer"), Q["q_orders_4"], {"c_nationkey": "min"}).select("id", "x", "y", "c_nationkey"))

_OLD, _TO = dict(enumerate(Q["q_orders_4"])), (5250, 5150)
_MOVES = [(0, (4450, 4650)), (3, (4850, 5050)), (2, (4700, 5400)), (1, _TO), (3, (5350, 4700))]
_NOW = _OLD | dict(_MOVES)
_query("moving_orders_final", _skyline("pts_orders", list(_NOW.values())))(lambda spark, d: _plain(moving.replay(io.points(spark, d, "pts_orders"), _OLD, _MOVES, narrow=_cut_scan(spark, d, "pts_orders")).result))
_query("moving_orders_recompute", _skyline("pts_orders", list(_NOW.values())))(lambda spark, d: _plain(moving.replay(io.points(spark, d, "pts_orders"), _OLD, _MOVES, "recompute", narrow=_cut_scan(spark, d, "pts_orders")).result))
_query("moving_mixed_final", _skyline("pts_customer", list(_NOW.values()), columns="id, x, y, c_nationkey", attrs={"c_nationkey": "min"}))(lambda spark, d: moving.replay(io.points(spark, d, "pts_customer"), _OLD, _MOVES, attrs={"c_nationkey": "min"}).result.select("id", "x", "y", "c_nationkey"))


# where the affected rows come from: the tiled store, or the cell store
_query("moving_orders_store_final", _skyline("pts_orders", list(_NOW.values())))(lambda spark, d: _plain(moving.replay(io.points(spark, d, "pts_orders").select("id", "x", "y"), _OLD, _MOVES, narrow=_store(spark, d).in_box).result))


@_query("moving_orders_cells_final", _skyline("pts_orders", list(_NOW.values())))
def _by_cells(spark: SparkSession, d: str) -> DataFrame:
    points, store = io.points(spark, d, "pts_orders").select("id", "x", "y"), _cells(spark, d)
    return _plain(moving.replay(points, _OLD, _MOVES, narrow=lambda box: cells.rows_near(points, store, box)).result)


@_query("mixed_customer_cells", _skyline("pts_customer", Q["q_orders_4"], columns="id, x, y, c_nationkey", attrs={"c_nationkey": "min"}))
def _mixed_cells(spark: SparkSession, d: str) -> DataFrame:
    points, store = io.points(spark, d, "pts_customer"), _cells(spark, d, "pts_customer")
    return mixed.search(points, Q["q_orders_4"], {"c_nationkey": "min"}, narrow=lambda box: cells.rows_near(points, store, box)).select("id", "x", "y", "c_nationkey")


def _delta_sql() -> str:
    before, after = (f"SELECT id FROM ({_skyline('pts_orders', sites)})" for sites in (Q["q_orders_4"], list(_NOW.values())))
    return f"SELECT CAST(5 AS BIGINT) AS version, id, '+' AS op FROM ({after} EXCEPT {before}) UNION ALL SELECT CAST(5 AS BIGINT), id, '-' FROM ({before} EXCEPT {after})"


@_query("moving_orders_delta", _delta_sql())
def _delta(spark: SparkSession, d: str) -> DataFrame:
    """What entered and what left between the first answer and the last."""
    points = io.points(spark, d, "pts_orders")
    before = index_search.search(points, Q["q_orders_4"], narrow=_cut_scan(spark, d, "pts_orders"))
    return moving.delta(before, moving.replay(points, _OLD, _MOVES, narrow=_cut_scan(spark, d, "pts_orders")).result, 5)


#: moves of a walk
_WALK = 1_000


@_query("moving_actions")
def _actions(spark: SparkSession, d: str) -> DataFrame:
    """Shares of actions over walks of at most 1,000 moves, by number of sites (geometry only): the first users of ``events`` are
    the sites, from their first places on, and their further reports in the order of time are the moves."""
    reports = io.points(spark, d, "pts_events").where("user_id is not null and ts is not null and x is not null and y is not null")
    group = [r.user_id for r in reports.select("user_id").distinct().orderBy("user_id").limit(10).collect()]
    nth = F.row_number().over(Window.partitionBy("user_id").orderBy("ts", "id"))
    own = reports.where(F.col("user_id").isin(group)).withColumn("nth", nth).where(F.col("nth") <= _WALK + 1)  # no walk goes beyond these
    found = sorted(own.select("user_id", "ts", "id", "x", "y", "nth").collect(), key=lambda r: (r.ts, r.id))
    rows = []
    for n in range(3, len(group) + 1):
        starts = {r.user_id: (r.x, r.y) for r in found if r.nth == 1 and r.user_id in group[:n]}
        moves = [(group.index(r.user_id), (r.x, r.y)) for r in found if r.nth > 1 and r.user_id in group[:n]][:_WALK]
        rows += [(n, a, s) for a, s in workloads.action_shares([starts[u] for u in group[:n]], moves).items()]
    return spark.createDataFrame(rows, "n int, action string, share double")


@_query("moving_cost")
def _cost(spark: SparkSession, d: str) -> DataFrame:
    """Mean milliseconds of a move by upkeep and by a search anew, and their ratio, by number of sites; answers agree."""
    points, rows = io.points(spark, d, "pts_orders").select("id", "x", "y"), []
    for n in (3, 6, 10):
        sites = workloads.random_sites((0, 9600, 0, 10000), n, 0.003, 5)
        moves, spent = workloads.walk(sites, 6, 9), {}
        for policy in ("update", "recompute"):
            log: list = []
            moving.replay(points, dict(enumerate(sites)), moves, policy, log=log, narrow=lambda box: io.points_in(spark, d, "pts_orders", box))
            spent[policy] = (sum(e["ms"] for e in log) / len(log), [e["size"] for e in log])
        rows.append((n, spent["update"][0], spent["recompute"][0], spent["update"][0] / spent["recompute"][0], spent["update"][1] == spent["recompute"][1]))
    return spark.createDataFrame(rows, "n int, update_ms double, recompute_ms double, ratio double, sizes_agree boolean")


_MOVED, _NEW_HULL = HULL[1], convex_hull([p for p in HULL if p != HULL[1]] + [_TO])


def _outside(h: list[Point], k: int) -> str:
    a, b = h[k % len(h)], h[(k + 1) % len(h)]
    return f"(y - {a[1]}) * ({b[0] - a[0]}) - (x - {a[0]}) * ({b[1] - a[1]}) < 0"


def _label_sql() -> str:
    ins = [" AND ".join(f"NOT ({_outside(h, k)})" for k in range(len(h))) for h in (HULL, _NEW_HULL)]
    i, j = HULL.index(_MOVED), _NEW_HULL.index(_TO)
    old, new = f"({_outside(HULL, i - 1)} OR {_outside(HULL, i)})", f"({_outside(_NEW_HULL, j - 1)} OR {_outside(_NEW_HULL, j)})"
    return f"SELECT id, CASE WHEN {ins[0]} AND {ins[1]} THEN 'keep' WHEN {ins[1]} THEN '++' WHEN {ins[0]} THEN '-' WHEN {old} AND {new} THEN 'x' WHEN {old} THEN '-' WHEN {new} THEN '+' ELSE 'untouched' END AS label FROM {io.view_sql('pts_orders')}"


_query("region_labels", _label_sql())(lambda spark, d: io.points(spark, d, "pts_orders").select("id", visible.region_label(HULL, _NEW_HULL, _MOVED, _TO, F.col("x"), F.col("y")).alias("label")))

_RING = visible.sorted_ring(HULL)
_CHAIN = ", ".join(f"CASE WHEN {_outside(_RING, k - 1)} OR {_outside(_RING, k)} THEN '{v[0]},{v[1]}' END" for k, v in enumerate(_RING))
_query("near_chains", f"SELECT id, concat_ws(';', {_CHAIN}) AS chain FROM {io.view_sql('pts_orders')}")(lambda spark, d: io.points(spark, d, "pts_orders").select("id", visible.near_chain(_RING, F.col("x"), F.col("y")).alias("chain")))

_AT = "2024-01-20 00:00:00"
_query("sites_asof", f"SELECT user_id AS qid, arg_max(x, ts_id) AS x, arg_max(y, ts_id) AS y FROM (SELECT *, (epoch_us(ts), id) AS ts_id FROM {io.view_sql('pts_events')} WHERE ts <= TIMESTAMP '{_AT}') GROUP BY user_id")(lambda spark, d: moving.sites_asof(io.points(spark, d, "pts_events"), _AT))


def _events_final_sql() -> str:
    """The last places of the first five users as one row, and the orders against them."""
    v = io.view_sql("pts_events")
    last = f"SELECT user_id, arg_max(x, (epoch_us(ts), id)) AS x, arg_max(y, (epoch_us(ts), id)) AS y FROM {v} WHERE user_id IN (SELECT DISTINCT user_id FROM {v} ORDER BY user_id LIMIT 5) GROUP BY user_id"
    one = ", ".join(f"max(CASE WHEN k = {k} THEN {c} END) AS {c}{k}" for k in range(1, 6) for c in "xy")
    dims = ", ".join(f"coalesce((p.x - x{k}) * (p.x - x{k}) + (p.y - y{k}) * (p.y - y{k}), 0) AS d{k}" for k in range(1, 6))
    weak, strict = " AND ".join(f"r.d{k} <= p.d{k}" for k in range(1, 6)), " OR ".join(f"r.d{k} < p.d{k}" for k in range(1, 6))
    return f"WITH q AS (SELECT {one} FROM (SELECT *, row_number() OVER (ORDER BY user_id) AS k FROM ({last}))), t AS (SELECT p.id, p.x, p.y, {dims} FROM {io.view_sql('pts_orders')} p, q) SELECT id, x, y FROM t p WHERE NOT EXISTS (SELECT 1 FROM t r WHERE {weak} AND ({strict}))"


@_query("moving_events_final", _events_final_sql())
def _events_final(spark: SparkSession, d: str) -> DataFrame:
    """All reports of five users, a batch for each day of the table, through the streaming consumer; the answer at the end."""
    reports = io.points(spark, d, "pts_events")
    group = [r.user_id for r in reports.select("user_id").distinct().orderBy("user_id").limit(5).collect()]
    upkeep = stream.Upkeep(io.points(spark, d, "pts_orders").select("id", "x", "y"), group)
    days: dict = {}  # of each day and user the newest report, from one scan
    for row in stream.newest(reports.where(F.col("user_id").isin(group)), F.to_date("ts").alias("day")).where("day is not null").collect():
        days.setdefault(row.day, []).append(row)
    for batch_id, day in enumerate(sorted(days)):
        upkeep.take(days[day], batch_id)
    return _plain(upkeep.state.result)


_W = {"tumbling": ("tumbling", "SELECT time_bucket(INTERVAL '1 hour', ts) AS start, count(*) AS reports, CAST(sum(x) AS BIGINT) AS sum_x FROM {} GROUP BY 1"), "sliding": ("sliding", "SELECT start, count(*) AS reports, CAST(sum(x) AS BIGINT) AS sum_x FROM (SELECT x, unnest([time_bucket(INTERVAL '15 minutes', ts), time_bucket(INTERVAL '15 minutes', ts) - INTERVAL '15 minutes', time_bucket(INTERVAL '15 minutes', ts) - INTERVAL '30 minutes', time_bucket(INTERVAL '15 minutes', ts) - INTERVAL '45 minutes']) AS start FROM {}) GROUP BY 1")}
for _kind, (_k, _text) in _W.items():
    _query(f"site_windows_{_kind}", _text.format(io.view_sql("pts_events")))(lambda spark, d, k=_k: stream.windows(io.points(spark, d, "pts_events"), k))
_query(
    "site_windows_session",
    f"""WITH e AS (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER w + INTERVAL '2 hours' THEN 0 ELSE 1 END AS fresh FROM {io.view_sql('pts_events')} WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
g AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM e)
SELECT user_id, min(ts) AS start, max(ts) + INTERVAL '2 hours' AS "end", count(*) AS reports FROM g GROUP BY user_id, k""",
)(lambda spark, d: stream.windows(io.points(spark, d, "pts_events"), "session"))


def _graph_sql() -> str:
    """Two places are neighbours if a stretch of their bisector inside the window is nearer to them than to any other place:
    every other place and every side of the window bounds the stretch from one end."""
    v = io.view_sql("pts_supplier")
    return f"""WITH p AS (SELECT x::DOUBLE AS x, y::DOUBLE AS y, min(id) AS id FROM {v} GROUP BY ALL),
w AS (SELECT min(x) - 1 AS xlo, max(x) + 1 AS xhi, min(y) - 1 AS ylo, max(y) + 1 AS yhi FROM p),
b AS (SELECT a.id AS src, c.id AS dst, a.x AS ax, a.y AS ay, (a.x + c.x) / 2 AS mx, (a.y + c.y) / 2 AS my, a.y - c.y AS ux, c.x - a.x AS uy FROM p a JOIN p c ON a.id < c.id),
t AS (
  SELECT src, dst, ux, uy, 2 * ((o.x - ax) * ux + (o.y - ay) * uy) AS slope, o.x * o.x + o.y * o.y - ax * ax - ay * ay - 2 * ((o.x - ax) * mx + (o.y - ay) * my) AS room FROM b JOIN p o ON o.id <> src AND o.id <> dst
  UNION ALL SELECT src, dst, ux, uy, ux, xhi - mx FROM b, w UNION ALL SELECT src, dst, ux, uy, -ux, mx - xlo FROM b, w
  UNION ALL SELECT src, dst, ux, uy, uy, yhi - my FROM b, w UNION ALL SELECT src, dst, ux, uy, -uy, my - ylo FROM b, w),
e AS (SELECT src, dst FROM t GROUP BY src, dst, ux, uy
  HAVING coalesce(min(CASE WHEN slope = 0 THEN room END), 0) >= 0 AND (min(CASE WHEN slope > 0 THEN room / slope END) - max(CASE WHEN slope < 0 THEN room / slope END)) * sqrt(ux * ux + uy * uy) > 1e-7)
SELECT src, dst FROM e UNION ALL SELECT dst AS src, src AS dst FROM e"""


@_query("cell_graph_supplier", _graph_sql())
def _graph(spark: SparkSession, d: str) -> DataFrame:
    return cells.edges(_cells(spark, d, "pts_supplier"))


def _vector_sql(d: int, sites: str, part: str, total: str) -> str:
    """Vectors of the first ``d`` entries against the sites of a subquery (column q)."""
    return f"""WITH p AS (SELECT CAST(vec_id AS BIGINT) AS id, [CAST(floor(CAST(v AS DOUBLE) * 10000.0::DOUBLE) AS BIGINT) for v in embedding[1:{d}]] AS loc FROM embeddings),
q AS ({sites}),
v AS (SELECT p.id, list({total}([{part} for z in list_zip(p.loc, q.q)]) ORDER BY q.q) AS v FROM p, q GROUP BY p.id)
SELECT id FROM v a WHERE NOT EXISTS (SELECT 1 FROM v b WHERE a.v <> b.v AND list_bool_and([z[1] <= z[2] for z in list_zip(b.v, a.v)]))"""


def _first_vectors(spark: SparkSession, d: str, size: int, metric: str) -> DataFrame:
    rows = io.vectors(spark, d, size)
    return vectors.search(rows, [tuple(r.loc) for r in rows.orderBy("id").limit(5).collect()], metric=metric).select("id")


_FIVE = "SELECT DISTINCT loc AS q FROM (SELECT loc FROM p ORDER BY id LIMIT 5)"
_query("dsky_vec8", _vector_sql(8, _FIVE, "(z[1] - z[2]) * (z[1] - z[2])", "list_sum"))(lambda spark, d: _first_vectors(spark, d, 8, "l2"))
_query("dsky_vec64_linf", _vector_sql(64, _FIVE, "abs(z[1] - z[2])", "list_max"))(lambda spark, d: _first_vectors(spark, d, 64, "linf"))
_L1_SITES = [(0, 0, 0), (500, -300, 200), (-400, 100, 300)]
_query("dsky_vec3_l1", _vector_sql(3, "SELECT unnest([" + ", ".join(f"[{a}, {b}, {c}]" for a, b, c in _L1_SITES) + "]) AS q", "abs(z[1] - z[2])", "list_sum"))(lambda spark, d: vectors.search(io.vectors(spark, d, 3), _L1_SITES, metric="l1").select("id"))


@_query("measure_walks")
def _walks(spark: SparkSession, d: str) -> DataFrame:
    """How many steps a greedy walk to the first site takes, beside half the root of the number of locations, and how much
    of the answer the published rule of expansion finds."""
    points, store = io.points(spark, d, "pts_supplier").select("id", "x", "y"), _cells(spark, d, "pts_supplier")
    n, rows = store.count(), []
    truth = index_search.search(points, Q["q_orders_4"])
    for seed in range(3):
        steps, rounds = {}, {}
        cell_search.start(points, store, _FIRST, "walk", seed, steps)
        found = cell_search.search(points, store, Q["q_orders_4"], expand="near_result", metrics=rounds)
        rows.append((seed, steps["walk_steps"], n**0.5 / 2, rounds["rounds"], rounds["visited"], cell_search.recall(found, truth)))
    return spark.createDataFrame(rows, "seed int, walk_steps int, half_root double, rounds int, visited int, recall double")


@_query("measure_orders")
def _measure(spark: SparkSession, d: str) -> DataFrame:
    """Searches over the store and what they cost, by method and number of sites, with totals over both."""
    sets = [Q["q_orders_4"], workloads.random_sites((0, 9596, 20, 9999), 8, 0.003, 1)]
    found = metrics.report(metrics.measures(_store(spark, d), sets))
    return found.select("method", "n", "runs", "s", "tiles_read", "pair_checks")


_COUNTS = ("entry_checks", "pair_checks", "distances", "nodes", "visited", "results")


def _traced(spark: SparkSession, rows: list[dict], by: tuple[str, ...]) -> DataFrame:
    kinds = {"n": "int", "share": "double", "points": "string", "rows": "bigint"}
    values = [(r["method"], *[r[c] for c in by], *[float(r.get(c, 0)) for c in _COUNTS]) for r in rows]
    columns = {"method": "string"} | {c: kinds[c] for c in by} | dict.fromkeys(_COUNTS, "double")
    table = pa.table(dict(zip(columns, map(list, zip(*values, strict=True)), strict=True)))
    return spark.createDataFrame(table, ", ".join(f"{c} {kind}" for c, kind in columns.items()))  # as Arrow, so no task and no worker reads it


_EXTENT = (0, 9596, 20, 9999)


@_query("workload_sites")
def _w1(spark: SparkSession, d: str) -> DataFrame:
    """W1, W6: number of sites from 2 to 10 within 0.3 % of the area, in exact search order."""
    return _traced(spark, workloads.compare(io.points(spark, d, "pts_orders"), _EXTENT, [(n, 0.003) for n in range(2, 11)], 2), ("n",))


@_query("workload_area")
def _w2(spark: SparkSession, d: str) -> DataFrame:
    """W2: six sites within 0.01 % to 0.75 % of the area."""
    return _traced(spark, workloads.compare(io.points(spark, d, "pts_orders"), _EXTENT, [(6, s / 100) for s in (0.01, 0.05, 0.1, 0.3, 0.5, 0.75)], 2), ("share",))


@_query("workload_density")
def _w3(spark: SparkSession, d: str) -> DataFrame:
    """W3: five classes of points of different density on one plane, six sites within 0.5 %."""
    found = workloads.compare_parts(io.points(spark, d, "pts_orders"), workloads.density_parts(), _EXTENT, [(6, 0.005)], 2)
    return _traced(spark, [{**r, "share": share} for share, rows in found.items() for r in rows], ("share",))


@_query("workload_cardinality")
def _w3c(spark: SparkSession, d: str) -> DataFrame:
    """W3c: an eighth, a quarter, a half and all of the rows."""
    found = workloads.compare_parts(io.points(spark, d, "pts_orders"), workloads.density_parts((0.125, 0.25, 0.5, 1.0)), _EXTENT, [(6, 0.003)], 2)
    return _traced(spark, [{**r, "share": share} for share, rows in found.items() for r in rows], ("share",))


@_query("trace_orders")
def _trace(spark: SparkSession, d: str) -> DataFrame:
    """Mean counts of four methods for 3, 6 and 10 sites."""
    return _traced(spark, workloads.compare(io.points(spark, d, "pts_orders"), _EXTENT, [(n, 0.003) for n in (3, 6, 10)], 3), ("n",))
