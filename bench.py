"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]: one JSON line."""

from __future__ import annotations

import json
import os
import time

HEADLINE = ["interp_lag6", "interp_lag8", "grad_tensor", "sched_trace_summary", "sched_volume_sweep", "region_tree", "lb_pair_after", "placement_weighted", "track_euler", "range_stats", "atoms_build", "message_bytes_xml", "interp_from_store", "null_messages", "track_fifty"]


def main() -> None:
    from pyspark.sql import SparkSession

    from flowlake import workloads

    sf = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "4")
    spark = SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.driver.memory", "8g").config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    out = {}
    for name in HEADLINE:
        began = time.time()
        workloads.QUERIES[name](spark, sf).write.format("noop").mode("overwrite").save()
        out[name] = round(time.time() - began, 3)
    print(json.dumps({"metric": "total_seconds", "value": round(sum(out.values()), 3), "unit": "sec", "queries": out, "sf": os.path.basename(sf.rstrip("/"))}))
    spark.stop()


if __name__ == "__main__":
    main()
