"""Times the headline queries; prints one JSON line."""

from __future__ import annotations

import json
import os
import sys
import time

from pyspark.sql import SparkSession

HEADLINE = [
    "report_q10_like", "detect_cap_q10", "detect_fd_phone", "detect_fd_priority", "detect_ineq_pairs", "lineage_q10", "contrib_sum_le", "removal_sum", "removal_two_levels",
    "combined_scores", "split_local", "split_global_cap", "candidate_weights", "explain_greedy", "influence_baseline", "stream_hourly_monitor",
]


def main() -> None:
    d, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
    spark = SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", "16").config("spark.driver.memory", "12g").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    from blameflow import experiments
    from blameflow.catalog import QUERIES

    took: dict[str, float] = {}
    for name in HEADLINE:
        began = time.perf_counter()
        QUERIES[name](spark, d).write.format("noop").mode("overwrite").save()
        took[name] = round(time.perf_counter() - began, 3)
        print(name, took[name], file=sys.stderr, flush=True)
    small = os.path.join(os.path.dirname(d.rstrip("/")), "sf0.01")
    tenth = [("tenth_", small)] if d.rstrip("/").endswith("sf0.1") and os.path.isdir(small) else []
    for name in ("cap", "phone"):
        for prefix, where in [("", d), *tenth]:  # seconds per stage, means over error rates, of the global splitter
            began = time.perf_counter()
            for stage, s in experiments.mean_seconds(experiments.sweep(spark, where, experiments.SCENARIOS[name], (0.02, 0.05), splitters=("global",))).items():
                took[f"{prefix}experiment_{name}_{stage}"] = s
            took[f"{prefix}experiment_{name}"] = round(time.perf_counter() - began, 3)
            print(f"{prefix}experiment_{name}", took[f"{prefix}experiment_{name}"], file=sys.stderr, flush=True)
    print(json.dumps({"metric": "headline queries and experiments, wall clock", "value": round(sum(took[n] for n in [*HEADLINE, "experiment_cap", "experiment_phone"]), 3), "unit": "sec", "queries": took, "sf": os.path.basename(d.rstrip("/"))}))


if __name__ == "__main__":
    main()
