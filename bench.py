"""Times the headline queries and prints one JSON line."""

from __future__ import annotations

import json
import os
import time

from pyspark.sql import SparkSession

from trajengine import queries as engine
from trajengine.metrics import drain
from trajengine.storage import carrier_units, layout

HEADLINE = ["range_spatial_tiled", "range_temporal_tiled", "range_simultaneous_hier", "range_simultaneous_tiled", "range_simultaneous_full", "base_day_quadtree", "base_rtree3d", "base_grid3d", "base_pivot_trie", "broadcast_join_hier", "port_visits_n400", "trajectory_hier_n50", "trajectory_tiled_n50", "trajectory_predicate_only", "knn_hier", "knn_tiled", "knn_g5_k10", "tcount_tiled", "cumulative_length"]
BUILDS = {"build_hier": "hierarchical", "build_tiled": "tiling", "build_day_quadtree": "day_quadtree", "build_rtree3d": "rtree3d", "build_grid3d": "grid3d", "build_pivot_trie": "pivot_trie"}


def main() -> None:
    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").appName("bench").config("spark.sql.shuffle.partitions", cpus).config("spark.driver.memory", "12g")
        .config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    took: dict[str, float] = {}
    drain(carrier_units(spark, sf_dir, "ev_week"))
    for name, method in BUILDS.items():
        began = time.time()
        layout(spark, sf_dir, "ev_week", method, engine.PARTS)
        took[name] = round(time.time() - began, 3)
    layout(spark, sf_dir, "ev_week", "full_scan", engine.PARTS)
    layout(spark, sf_dir, "ev_trip", "tiling", engine.PARTS)
    for name in HEADLINE:
        began = time.time()
        drain(engine.QUERIES[name](spark, sf_dir))
        took[name] = round(time.time() - began, 3)
    for m in (5, 30):
        layout(spark, sf_dir, "ev_week", "tiling", m)
        began = time.time()
        for box in engine.workloads.ranges("st", 0.25, n=2):
            drain(engine.range_query(layout(spark, sf_dir, "ev_week", "tiling", m), box=box, mode="simultaneous"))
        took[f"ranges_st_p25_parts{m}"] = round(time.time() - began, 3)
    print(json.dumps({"metric": "total_headline_seconds", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": sf_dir.rsplit("sf", 1)[-1]}))


if __name__ == "__main__":
    main()
