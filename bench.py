"""Times the headline queries and prints one JSON line. BENCH_SF_DIR, BENCH_CPUS and BENCH_QUERIES choose the rest."""

from __future__ import annotations

import json
import os
import sys
import time

HEADLINE = [
    "exact_counts_part", "ms_build_part", "ms_estimate_part", "ms_lookup_broadcast", "ms_lookup_join", "blocked_estimate_part",
    "bloom_probe_parts", "rm_batch_estimate_part", "rm_online_estimate", "mi_bulk_estimate", "union_by_partition",
    "product_orders_lineitem", "iceberg_candidates", "iceberg_verified", "fixed_threshold_rescan", "join_having_ge",
    "join_having_verified", "join_counts", "bloomjoin_classic", "bifocal_filter", "bifocal_exact", "window_rolling_estimates",
    "trigger_alerts", "frequency_profile", "counter_bits_word", "sweep_gamma",
]


def main() -> None:
    sf = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    root = os.path.dirname(os.path.abspath(__file__))
    sys.path.insert(0, root)
    os.environ["PYTHONPATH"] = f"{root}:{os.environ.get('PYTHONPATH', '')}"
    from pyspark.sql import SparkSession

    spark = (
        SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.driver.memory", "8g")
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from mfilter import catalogue

    names = os.environ.get("BENCH_QUERIES", ",".join(HEADLINE)).split(",")
    spark.read.parquet(f"{sf}/lineitem.parquet").groupBy("l_returnflag").count().collect()
    took: dict[str, float] = {}
    for name in names:
        best = float("inf")
        for _ in range(2):  # the first run of a query compiles its code
            began = time.time()
            catalogue.QUERIES[name](spark, sf).write.format("noop").mode("overwrite").save()
            best = min(best, time.time() - began)
        took[name] = round(best, 3)
    spark.stop()
    print(json.dumps({"metric": "headline_queries_total", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": sf}))


if __name__ == "__main__":
    main()
