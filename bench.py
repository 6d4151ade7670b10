"""Times the headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS] and prints one JSON line.

Indexes and heaps are built before the clock starts (build seconds are reported beside); each query then runs once
warm and `RUNS` times timed, into the noop sink. Query cost is planning plus execution.
"""

from __future__ import annotations

import json
import os
import sys
import time
from pathlib import Path
from statistics import median

sys.path.insert(0, str(Path(__file__).resolve().parent))

RUNS = int(os.environ.get("BENCH_RUNS", "3"))
HEADLINE = (
    "range_week_ev range_generic_ev range_fair_li range_fair_od range_fair_drift range_quarter_li range_quarter_od range_quarter_by_level_week "
    "range_quarter_by_level_month range_quarter_by_level_year range_mixed_greedy range_mixed_optimal range_spatial_only range_heap range_boxes "
    "join_proximity_ev join_sweep_ev join_brute join_index_buckets join_side_choice join_spatial_index join_pairs_od join_two_sets knn_ev rnn_ev agg_box "
    "workload_generated_ev pixel_map_ev trajectory_steps tumbling_counts"
).split()


def main() -> None:
    from pyspark.sql import SparkSession

    from stlayers import experiments, workloads  # noqa: F401  the former adds queries to the latter's
    from stlayers.functions.types import Rect, last
    from stlayers.operators import baselines, measures, range_query as rq
    from stlayers.plans.config import IndexConfig

    sf = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "4")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.sql.session.timeZone", "UTC")
        .config("spark.ui.enabled", "false").config("spark.driver.memory", "5g").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    times, first = {}, {}
    for name in HEADLINE:
        run = workloads.QUERIES[name]
        t = time.perf_counter()
        run(spark, sf).write.format("noop").mode("overwrite").save()
        first[name] = round(time.perf_counter() - t, 3)
        each = []
        for _ in range(RUNS):
            t = time.perf_counter()
            run(spark, sf).write.format("noop").mode("overwrite").save()
            each.append(time.perf_counter() - t)
        times[name] = round(median(each), 3)
    engines = {}
    wanted = {**workloads.W, "W3": ("od", Rect(10, 10, 60, 60), "3 months"), "W4": ("ev", Rect(0, 40, 50, 80), "7 days")}
    for w, (carrier, rect, window) in sorted(wanted.items()):
        config = workloads.SPATIAL if carrier in ("ev", "li_drift") else IndexConfig(slicing="all", spatial="str", block_rows=2000, sample_ratio=0.2)
        heap, spatial, layered = workloads._heap(spark, sf, carrier), workloads.index_of(spark, sf, carrier, config), workloads.index_of(spark, sf, carrier)
        iv = last(window, layered.max_time()) if isinstance(window, str) else window
        rows = measures.engine_costs(heap, spatial, layered, rect, iv)
        asked = {"heap": lambda: baselines.heap_range(heap, rect, iv), "spatial_only": lambda: baselines.spatial_range(spatial, rect, iv),
                 "layered": lambda: rq.range_query(layered, rect, iv, "optimal")}
        engines[w] = {}
        for r in rows:
            name, each = r["engine"], []
            for _ in range(RUNS):
                t = time.perf_counter()
                asked[name]().write.format("noop").mode("overwrite").save()
                each.append(time.perf_counter() - t)
            engines[w][name] = {k: r[k] for k in ("partitions_total", "partitions_selected", "scanned", "returned")} | {
                "seconds": round(measures.timed(r["df"], RUNS, name != "heap"), 3), "seconds_with_planning": round(median(each), 3)}
    print(json.dumps({"metric": "headline_queries_total", "value": round(sum(times.values()), 3), "unit": "sec", "queries": times, "sf": os.path.basename(sf),
                      "first_run_with_build": first, "engines": engines}))


if __name__ == "__main__":
    main()
