"""Times the headline graph queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

from __future__ import annotations

import json
import os
import time

from pyspark.sql import SparkSession

from edgeflow.queries import QUERIES

HEADLINE = [
    "wcc_edge_scan", "wcc_lookahead", "wcc_adaptive", "wcc_sorted_shard", "wcc_order_part", "wcc_jump",
    "pagerank_fixed5_edge_scan", "pagerank_fixed5_sorted_shard", "bfs_horizon", "sssp_quantity", "csr_index", "packed_adjacency", "request_windows",
]


def main() -> None:
    sf_dir, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").config("spark.driver.memory", "8g").config("spark.sql.shuffle.partitions", cpus)
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    QUERIES["degrees"](spark, sf_dir).write.format("noop").mode("overwrite").save()  # the session's start isn't a query's
    took = {}
    for name in HEADLINE:
        began = time.monotonic()
        QUERIES[name](spark, sf_dir).write.format("noop").mode("overwrite").save()
        took[name] = round(time.monotonic() - began, 3)
    print(json.dumps({"metric": "graph_headline_total", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": os.path.basename(sf_dir.rstrip("/")).removeprefix("sf")}))


if __name__ == "__main__":
    main()
