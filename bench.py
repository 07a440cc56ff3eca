"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]: one JSON line with seconds (median of runs after a warm-up).

Pairs of an engine plan and its baseline have their ratio under "ratios"; equal results are checked first.
"""

from __future__ import annotations

import json
import os
import statistics
import sys
import time

ROOT = os.path.dirname(os.path.abspath(__file__))
os.environ["PYTHONPATH"] = f"{ROOT}:{os.environ.get('PYTHONPATH', '')}"
SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
RUNS = int(os.environ.get("BENCH_RUNS", "3"))
#: What is compared: name, engine's query, baseline's query.
PAIRS = [
    ("neighbours_vs_sql", "between_neighbours_part", "baseline_neighbours_sql"),
    ("fused_vs_series", "tri_state_avg", "tri_state_unfused"),
    ("fused_vs_subqueries", "tri_state_avg", "baseline_subqueries"),
    ("pushed_vs_full", "period_compare", "period_unpushed"),
    ("lattice_vs_builtin_cube", "cube_lattice_sum", "cube_builtin_sum"),
    ("expand_vs_builtin_cube", "cube_expand_sum", "cube_builtin_sum"),
    ("attach_vs_recube", "cube_then_avg", "baseline_recube"),
    ("dependent_vs_group_join_group", "above_avg_cube", "baseline_group_join_group"),
    ("window_vs_join", "window_strategy", "above_avg_join"),
    ("hash_vs_indexed_probe", "tri_state_avg", "tri_state_indexed_probe"),
]
MORE = ["cube_paths_sum", "cube_divide_sum", "sales_and_payments", "site_local_join", "sql_neighbours", "points_totals"]


def main() -> None:
    from pyspark.sql import SparkSession

    spark = (
        SparkSession.builder.master(f"local[{CPUS}]").config("spark.sql.shuffle.partitions", CPUS).config("spark.driver.memory", "8g")
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from attachagg.plans.measures import bag
    from attachagg.workloads import QUERIES

    def run(name: str) -> float:
        t = time.perf_counter()
        QUERIES[name](spark, SF).write.format("noop").mode("overwrite").save()
        return time.perf_counter() - t

    names = list(dict.fromkeys([n for _, a, b in PAIRS for n in (a, b)] + MORE))
    small = SF.replace("sf0.1", "sf0.01")
    for label, a, b in PAIRS:
        x, y = QUERIES[a](spark, small), QUERIES[b](spark, small)
        if set(x.columns) == set(y.columns) and bag(x) != bag(y):
            sys.exit(f"{label}: results differ")
    seconds = {}
    for n in names:
        run(n)
        seconds[n] = round(statistics.median(run(n) for _ in range(RUNS)), 3)
    ratios = {label: round(seconds[b] / seconds[a], 2) for label, a, b in PAIRS}
    print(json.dumps({"metric": "total_seconds", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "ratios": ratios, "sf": os.path.basename(SF)}))


if __name__ == "__main__":
    main()
