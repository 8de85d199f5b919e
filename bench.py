"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

The tables that queries share are derived and timed first, as `prepare_...`, so a query's own figure holds its own work only.
`relearn_window` and `update_shift` are the two ways of upkeep over a window of 6,000 and a shift of 1,000 posed queries."""

from __future__ import annotations

import json
import os
import time

from pyspark.sql import SparkSession

PREPARED = ["catalog", "queries", "exact", "listed", "stats", "classes", "members", "centres", "tight", "mapped", "estimated", "profile"]
HEADLINE = ["catalog_masks", "query_overlap", "frequent_levelwise", "frequent_cube", "class_overlap_levelwise", "map_queries", "estimate_stats", "plan_coverage_greedy", "plan_residual_greedy", "plan_utility_g090", "distinct_answers", "precision_k2", "latency_profile", "class_drift"]


def main() -> None:
    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", "16").config("spark.driver.memory", os.environ.get("BENCH_MEMORY", "12g"))
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from sourcewise import registry
    from sourcewise.operators import maintain
    from sourcewise.plans import workloads
    from sourcewise.plans.workbench import bench
    from sourcewise.sources.io import checkpointed

    seconds = {}

    def timed(name: str, work):
        began = time.perf_counter()
        out = work()
        seconds[name] = round(time.perf_counter() - began, 3)
        return out

    spark.range(1).count()
    shared = bench(spark, sf_dir)
    for name in PREPARED:
        timed(f"prepare_{name}", lambda: getattr(shared, name))
    for name in HEADLINE:
        timed(name, lambda: registry.QUERIES[name](spark, sf_dir).write.format("noop").mode("overwrite").save())
    size, shift = workloads.scaled(shared, 6000, 1000) if shared.log.count() < 15000 else (6000, 1000)
    _, stats, _, exact = workloads.drift_table(shared)
    window = checkpointed(workloads.between(shared, 0, size))
    batch = checkpointed(workloads.between(shared, size, size + shift))
    later = checkpointed(workloads.between(shared, shift, size + shift))
    state = maintain.learn(window, exact, stats)
    timed("relearn_window", lambda: maintain.learn(later, exact, stats))
    timed("update_shift", lambda: maintain.update(state, batch, stats, window=size))
    print(json.dumps({"metric": "headline_total", "value": round(sum(seconds[n] for n in HEADLINE), 3), "unit": "sec", "queries": seconds, "sf": sf_dir.rstrip("/").rsplit("sf", 1)[-1]}))
    spark.stop()


if __name__ == "__main__":
    main()
