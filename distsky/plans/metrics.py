"""Cost measures as rows, and reports over them."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from distsky.functions.hull import Point, reduce_sites
from distsky.operators import index_search
from distsky.sources.tiles import Tiling

SCHEMA = "method string, n int, h int, s bigint, tiles bigint, tiles_read bigint, rows_read bigint, waves int, entry_checks bigint, pair_checks bigint, distances bigint, wall_ms double, hull_ms double, jvm_cpu_ms double"
#: the walk over a store and its switches: variants and the baseline
METHODS: dict[str, dict] = {
    "index": {},
    "index_all_sites": {"key": "all_sites"},
    "index_no_box": {"use_box": False},
    "index_no_rectangles": {"use_rect_test": False},
    "branch_and_bound": {"key": "all_sites", "reduce": False, "use_box": False, "interior": False},
}


def jvm_cpu_ms(spark: SparkSession) -> float:
    """CPU time of the driver's JVM so far; in local mode that is all of the engine but Python workers."""
    bean = spark._jvm.java.lang.management.ManagementFactory.getOperatingSystemMXBean()
    get = spark._jvm.java.lang.Class.forName("com.sun.management.OperatingSystemMXBean").getMethod("getProcessCpuTime", spark.sparkContext._gateway.new_array(spark._jvm.java.lang.Class, 0))
    return get.invoke(bean, spark.sparkContext._gateway.new_array(spark._jvm.java.lang.Object, 0)) / 1e6


def measure(tiling: Tiling, sites: list[Point], method: str = "index") -> dict:
    """One search over a store, with the counters that its tasks return as data: tiles and rows opened, rectangles and
    pairs tested, two distances for each site of a pair, time and CPU."""
    spark = tiling.summary.sparkSession
    began = time.perf_counter()
    hull = reduce_sites(sites)
    hull_ms = (time.perf_counter() - began) * 1000
    log: dict = {}
    cpu, began = jvm_cpu_ms(spark), time.perf_counter()
    index_search.search_tiled(tiling, sites, log, **METHODS[method])
    ms = (time.perf_counter() - began) * 1000
    used = len(hull) if METHODS[method].get("reduce", True) else len(set(sites))
    return {
        "method": method, "n": len(sites), "h": len(hull), "s": log["results"], "tiles": log["tiles"], "tiles_read": log["tiles_read"], "rows_read": log["rows_read"], "waves": log["waves"],
        "entry_checks": log["entry_checks"], "pair_checks": log["pair_checks"], "distances": 2 * used * log["pair_checks"], "wall_ms": ms, "hull_ms": hull_ms, "jvm_cpu_ms": jvm_cpu_ms(spark) - cpu,
    }


def measures(tiling: Tiling, site_sets: list[list[Point]], methods: tuple[str, ...] = tuple(METHODS)) -> DataFrame:
    rows = [measure(tiling, sites, m) for sites in site_sets for m in methods]
    return tiling.summary.sparkSession.createDataFrame([tuple(r.values()) for r in rows], SCHEMA)


def report(measures: DataFrame) -> DataFrame:
    """Means by method, by number of sites, and over everything (grouping sets)."""
    return measures.cube("method", "n").agg(F.count(F.lit(1)).alias("runs"), F.avg("s").alias("s"), F.avg("tiles_read").alias("tiles_read"), F.avg("pair_checks").alias("pair_checks"), F.avg("wall_ms").alias("wall_ms"))
