"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; one JSON line.

Arguments name experiments of tickjoin.bench to run instead (python bench.py e12 e18), each printing its
ledger; `python bench.py cores` measures the speed-up over cores.
"""

from __future__ import annotations

import json
import os
import subprocess
import sys
import time

from pyspark.sql import SparkSession

HEADLINE = (
    "join_uniform_grid", "join_sorted_scan", "join_zcurve", "join_packed_tree", "join_quantised_tree", "join_tile_merge", "join_twin_tree_nested",
    "kernel_twin_tree_nested", "join_sweep_forward", "parallel_twin_tree", "join_moving_tree", "join_dual_tree", "predict_static_grid_k10",
    "gaussian_h10", "network_sparse", "fish_attract", "lineitem_date_price", "tumbling_ticks",
)


def session() -> SparkSession:
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").appName("tickjoin-bench").config("spark.driver.memory", "12g").config("spark.sql.shuffle.partitions", cpus)
        .config("spark.sql.session.timeZone", "UTC").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def main() -> None:
    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    spark = session()
    if sys.argv[1:] == ["cores"]:  # speed-up: this program again on 1, 2, 4, ... cores
        spark.stop()
        for n in (1, 2, 4, 8, 12):
            if n <= (os.cpu_count() or 1):
                subprocess.run([sys.executable, __file__, "speed_up"], env=os.environ | {"BENCH_CPUS": str(n)}, check=True)
        return
    if sys.argv[1:] == ["speed_up"]:
        from tickjoin import bench

        print(json.dumps({"cores": spark.sparkContext.defaultParallelism, "seconds": bench.speed_up(spark, sf_dir)}))
        return
    if sys.argv[1:]:
        from tickjoin import bench

        for name in sys.argv[1:]:
            bench.EXPERIMENTS[name](spark, sf_dir).show(200, truncate=False)
        return
    from tickjoin.catalog import QUERIES, uni, uni_queries, uni_trace

    began = time.perf_counter()
    uni_queries(spark, sf_dir), uni_trace(spark, sf_dir), uni(spark, sf_dir)
    prepared = time.perf_counter() - began
    print("prepared", round(prepared, 3), file=sys.stderr, flush=True)
    took = {}
    for name in HEADLINE:
        began = time.perf_counter()
        QUERIES[name](spark, sf_dir).write.format("noop").mode("overwrite").save()
        took[name] = round(time.perf_counter() - began, 3)
        print(name, took[name], file=sys.stderr, flush=True)
    print(json.dumps({"metric": "total_seconds", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": sf_dir.rsplit("sf", 1)[-1], "prepared": round(prepared, 3)}))


if __name__ == "__main__":
    main()
