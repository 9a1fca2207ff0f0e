"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

from __future__ import annotations

import json
import os
import time

from pyspark.sql import SparkSession


def main() -> None:
    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC")
        .config("spark.driver.memory", "16g").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from outsum.experiments import CONFIDENCES, COVER, FIT
    from outsum.operators import baselines, methods
    from outsum.plans import cells
    from outsum.sources import workloads
    from outsum.spec import Sampler, Stop

    # the published data sets have 5,800 to 1.5 million rows: the smaller sibling directory is nearest to the first two
    small = os.path.join(os.path.dirname(sf_dir.rstrip("/")), "sf0.01")
    small = small if os.path.isdir(small) else sf_dir

    def search(log: str, method: str, k: int, size: int = 16, folder: str = sf_dir, **more):
        df, spec = workloads.planted_log(spark, folder, log)
        return lambda: methods.run(method, df, spec, Stop(max_patterns=k), Sampler(size, 0), fit=FIT, **more).information_gain

    def built(log: str, fn, folder: str = sf_dir):
        df, spec = workloads.planted_log(spark, folder, log)
        return lambda: fn(df, spec)

    runs = {
        "meet_global_order_k10": search("order", "meet_global", 10),
        "meet_global_line_k10": search("line", "meet_global", 10),
        "meet_global_star_k10": search("star", "meet_global", 10),
        "meet_local_star_k10": search("star", "meet_local", 10, 256),
        "sample_cube_local_star_k10": search("star", "sample_cube_local", 10, 256),
        "meet_global_order_distributed_k10": search("order", "meet_global", 10, plan="bitmask"),
        "sample_cube_global_order_k4": search("order", "sample_cube_global", 4),
        "cube_global_order_k3": search("order", "cube_global", 3),
        "cells_star": built("star", lambda df, spec: cells.build(df, spec).count()),
        "tree_multiway_order": built("order", lambda df, spec: baselines.tree(df, spec, max_depth=4).information_gain),
        "cover_event_k5": built("event", lambda df, spec: baselines.cover(df, spec, Stop(max_patterns=5), 0.6).information_gain),
        "nested_gain_event_k5": built("event", lambda df, spec: baselines.nested_gain(df, spec, Stop(max_patterns=5), 0.1).information_gain),
        # 50 patterns at the published sizes
        "small_meet_global_order_k50": search("order", "meet_global", 50, folder=small),
        "small_meet_global_line_k50": search("line", "meet_global", 50, folder=small),
        "small_meet_local_order_k50": search("order", "meet_local", 50, 256, folder=small),
        "small_sample_cube_local_order_k50": search("order", "sample_cube_local", 50, 256, folder=small),
        "small_cube_global_order_k50": search("order", "cube_global", 50, folder=small),
        "small_nested_gain_order_k50": built("order", lambda df, spec: baselines.nested_gain(df, spec, Stop(max_patterns=50), 0.08).information_gain, small),
        "small_cover_order_k50": built("order", lambda df, spec: max(s.information_gain for _, s in baselines.cover_grid(df, spec, Stop(max_patterns=50), COVER[-2:])), small),
        "small_tree_multiway_grid_order": built("order", lambda df, spec: max(g for *_, g in baselines.tree_grid(df, spec, "multiway", CONFIDENCES, (2, 8, 32, 128))[0]), small),
        "small_tree_binary_grid_order": built("order", lambda df, spec: max(g for *_, g in baselines.tree_grid(df, spec, "binary", CONFIDENCES, (2, 8, 32, 128))[0]), small),
    }
    spark.range(1000).selectExpr("sum(id)").collect()
    took, gains = {}, {}
    for name, fn in runs.items():
        began = time.monotonic()
        gains[name] = round(float(fn()), 3)
        took[name] = round(time.monotonic() - began, 3)
    print(json.dumps({"metric": "total seconds of headline queries", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "results": gains, "sf": os.path.basename(sf_dir.rstrip("/"))}))
    spark.stop()


if __name__ == "__main__":
    main()
