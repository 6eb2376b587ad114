"""Headline timings: prints one JSON line. BENCH_SF_DIR and BENCH_CPUS choose the input and the cores; BENCH_TIMES the runs (the shortest is taken).

The slide sweep is timed for the strategy that the planner chooses (*auto*) too, and beside the time of a bare scan. Below a slide of 40 a buffering operator copies each
row into up to 4,000 extents, so the steep end of the sweep runs on the first BENCH_PREFIX rows, for both."""

from __future__ import annotations

import json
import os
import sys
import time

ROOT = os.path.dirname(os.path.abspath(__file__))
sys.path.insert(0, ROOT)
os.environ["PYTHONPATH"] = ROOT + os.pathsep + os.environ.get("PYTHONPATH", "")

SLIDES, STEEP = [1, 10, 40, 100, 400, 1000, 4000], [1, 4, 10]
QUERIES = [
    "baseline_h7_scan", "fold_w1_extremes_rows", "fold_w1_extremes_pane", "fold_w1_extremes_blocks", "fold_w1_extremes_native", "baseline_h1_w1_buffered", "fold_w1_counts_rows", "fold_w1_counts_delta",
    "fold_w2_rows_1000_10_rows", "fold_w2_rows_1000_10_delta", "fold_w2_rows_1000_10_pane", "fold_w4_partitioned_type", "cell_w3_counts_delta", "cell_w3_counts_window", "cell_w3_extremes_frame", "cell_w5_every_5_ranks",
    "fold_w19_median_holistic", "fold_w19_median_rows", "exp2_w9_accuracy", "exp3_w10_accuracy", "exp2_w9_curve", "exp3_w10_curve_flush", "measure_m5_w9_latency_external", "closer_f8_exact",
]


def main() -> None:
    from pyspark.sql import SparkSession

    d, cpus, times = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8"), int(os.environ.get("BENCH_TIMES", "2"))
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").appName("bench").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.shuffle.partitions", cpus)
        .config("spark.sql.session.timeZone", "UTC").config("spark.driver.memory", "8g").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from extentflow import workloads

    def seconds(name: str) -> float:
        took = []
        for _ in range(times):
            t = time.time()
            workloads.QUERIES[name](spark, d).write.format("noop").mode("overwrite").save()
            took.append(time.time() - t)
        return round(min(took), 3)

    names = [*QUERIES, *(f"exp1_w8_slide{s}_{how}" for s in SLIDES for how in ("auto", "blocks", "range", "buffered") if f"exp1_w8_slide{s}_{how}" in workloads.QUERIES)]
    workloads.QUERIES["fold_w1_extremes_blocks"](spark, d).write.format("noop").mode("overwrite").save()  # warm-up
    got = {n: seconds(n) for n in names}
    from extentflow import spec as S
    from extentflow.operators import aggregates as A
    from extentflow.operators import buffered
    from extentflow.operators.fold import fold
    from extentflow.sources import tables

    rows = int(os.environ.get("BENCH_PREFIX", "5000"))
    prefix = tables.events(spark, d).where(f"pos < {rows}")
    for s in STEEP:
        spec, top = S.sliding(4000, s, "pos"), [A.max_("c", "max_c")]
        for how in ("auto", "buffered"):
            t = time.time()
            (fold(prefix, spec, top) if how == "auto" else buffered.buffered_fold(prefix, spec, top)).write.format("noop").mode("overwrite").save()
            got[f"exp1_prefix_slide{s}_{how}"] = round(time.time() - t, 3)
    steep = {str(s): round(got[f"exp1_prefix_slide{s}_buffered"] / got[f"exp1_prefix_slide{s}_auto"], 2) for s in STEEP}
    over_scan = {str(s): round(got[f"exp1_w8_slide{s}_auto"] / got["baseline_h7_scan"], 1) for s in SLIDES}
    gain = {str(s): round(got[f"exp1_w8_slide{s}_buffered"] / got[f"exp1_w8_slide{s}_auto"], 2) for s in SLIDES if f"exp1_w8_slide{s}_buffered" in got}
    print(json.dumps({"metric": "windowed_queries_total", "value": round(sum(got.values()), 3), "unit": "sec", "queries": got, "buffered_over_one_pass_by_slide": gain, "buffered_over_one_pass_on_prefix": steep, "one_pass_over_scan_by_slide": over_scan, "sf": d.rstrip("/").rpartition("sf")[2], "cpus": int(cpus)}))
    spark.stop()


if __name__ == "__main__":
    main()
