"""Runs headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS] and prints one JSON line.

Tiled stores and cell stores are built first, as the published runs had prebuilt indexes; ``built`` tells how long that
"""

import json
import os
import sys
import time

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))

HEADLINE = (
    "dsky_orders_index", "dsky_orders_bnb", "dsky_orders_store_index", "dsky_orders_store_index_all_sites", "dsky_orders_store_branch_and_bound", "dsky_orders_cell", "dsky_orders_pushed", "dsky_orders_store_top10",
    "dsky_customer_vs_suppliers", "dsky_supplier_vs_customers", "dsky_customer_vs_local_orders", "dsky_events_ties", "dsky_lineitem_all", "mixed_customer", "moving_orders_final", "moving_orders_recompute", "skyline_part_by_brand",
    "workload_sites", "workload_area", "workload_density", "workload_cardinality", "moving_actions", "moving_cost",
)


def ratio(rows: list[dict], by: str, column: str, method: str, base: str = "branch_and_bound") -> dict:
    """{setting: method / base} of one count."""
    at = {(r[by], r["method"]): r[column] for r in rows}
    return {str(k): round(at[k, method] / at[k, base], 2) for k in sorted({r[by] for r in rows}) if at.get((k, base))}


def main() -> None:
    from pyspark.sql import SparkSession

    from distsky.plans import catalogue

    sf_dir, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
    spark = SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.ui.enabled", "false").config("spark.driver.memory", "8g").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    run = lambda name: catalogue.QUERIES[name](spark, sf_dir).collect()
    run("dsky_orders_index")  # compiles the shared code
    built, times, kept = {}, {}, {}
    for name, build in (("tiles", catalogue._store), ("cells", catalogue._cells)):
        begin = time.perf_counter()
        build(spark, sf_dir)
        built[name] = round(time.perf_counter() - begin, 3)
    for name in HEADLINE:
        spent = []
        for _ in range(3 if name.startswith("dsky") else 1):  # searches are short: the median of three
            begin = time.perf_counter()
            rows = run(name)
            spent.append(time.perf_counter() - begin)
        times[name] = round(sorted(spent)[len(spent) // 2], 3)
        kept[name] = [r.asDict() for r in rows] if name.startswith(("workload", "moving_")) else []
    spark.stop()
    sites, area = kept["workload_sites"], kept["workload_area"]
    ratios = {
        "index_time_to_bnb_over_store": round(times["dsky_orders_store_index"] / times["dsky_orders_store_branch_and_bound"], 2),
        "cell_time_to_bnb_over_store": round(times["dsky_orders_cell"] / times["dsky_orders_store_branch_and_bound"], 2),
        "pair_checks_cell_to_bnb_by_n": ratio(sites, "n", "pair_checks", "cell_graph"),
        "pair_checks_index_to_bnb_by_n": ratio(sites, "n", "pair_checks", "index"),
        "distances_index_to_bnb_by_n": ratio(sites, "n", "distances", "index"),
        "nodes_index_to_bnb_by_n": ratio(sites, "n", "nodes", "index"),
        "nodes_all_sites_to_bnb_by_n": ratio(sites, "n", "nodes", "index_all_sites"),
        "pair_checks_cell_to_bnb_by_area": ratio(area, "share", "pair_checks", "cell_graph"),
        "upkeep_to_recompute_by_n": {str(r["n"]): round(r["ratio"], 2) for r in kept["moving_cost"]},
        "moves_that_rebuild_by_n": {str(r["n"]): round(r["share"], 3) for r in kept["moving_actions"] if r["action"] == "REBUILD"},
    }
    print(json.dumps({"metric": "total_query_time", "value": round(sum(times.values()), 3), "unit": "sec", "queries": times, "sf": sf_dir, "built": built, "ratios": ratios}))


if __name__ == "__main__":
    main()
