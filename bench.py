"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

from __future__ import annotations

import json
import os
import sys
import tempfile
import time

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))

HEADLINE = (
    "grid_square_w1", "grid_optimal_w1", "grid_adaptive_w1", "hash_baseline_w1",
    "grid_square_w2", "grid_optimal_w2", "grid_square_w3", "grid_optimal_w3", "grid_adaptive_w3",
    "grid_square_w4", "grid_optimal_w4", "grid_square_w5", "grid_optimal_w5", "grid_adaptive_w5", "hash_baseline_w5",
    "skew_loads_z", "load_curve_w1", "ratio_curve_w5_k4", "join_asof_events", "agg_cube",
)


def session():
    from pyspark.sql import SparkSession

    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .config("spark.sql.shuffle.partitions", cpus)
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.driver.memory", os.environ.get("BENCH_MEMORY", "6g"))
        .config("spark.checkpoint.dir", tempfile.mkdtemp(prefix="bench-"))
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("OFF")
    return spark


def main() -> None:
    from gridjoin.plans import catalogue

    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    spark = session()
    catalogue.QUERIES["grid_square_w1"](spark, sf_dir).collect()  # starts the engine
    took, ratio = {}, None
    for name in HEADLINE:
        began = time.perf_counter()
        rows = catalogue.QUERIES[name](spark, sf_dir).collect()
        took[name] = round(time.perf_counter() - began, 3)
        if name == "ratio_curve_w5_k4":
            ratio = round(max(r["ratio"] for r in rows[1:]), 4)
        spark.catalog.clearCache()
    loads = {}
    for key in ("w1", "w2", "w3"):
        spectrum = catalogue.QUERIES[f"mapping_spectrum_{key}"](spark, sf_dir).collect()
        square = next(r["ilf"] for r in spectrum if r["n"] == r["m"])
        loads[key] = round(square / min(r["ilf"] for r in spectrum), 2)
    lines = spark.read.parquet(f"{sf_dir}/lineitem.parquet").count()
    measured = {key: round(took[f"grid_adaptive_{key}"] / took[f"grid_optimal_{key}"], 2) for key in ("w1", "w3", "w5")}
    skew = {r["z"]: round(r["hash_max"] / max(r["grid_max"], 1), 2) for r in catalogue.QUERIES["skew_loads_z"](spark, sf_dir).collect()}
    measures = {"square_by_best_load_64": loads, "max_ratio_w5_k4": ratio, "hash_by_grid_load_16": skew, "adaptive_by_optimal_time": measured, "lines_per_sec_grid_optimal_w5": round(lines / took["grid_optimal_w5"])}
    print(json.dumps({"metric": "headline queries, total", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": os.path.basename(sf_dir).removeprefix("sf"), "measures": measures}))
    spark.stop()


if __name__ == "__main__":
    main()
