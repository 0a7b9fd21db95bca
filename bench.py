"""Times the headline queries and prints one JSON line."""

from __future__ import annotations

import json
import os
import time

from pyspark.sql import SparkSession

from bucketjoin import workloads

HEADLINE = [
    "join_w1_staged_m50", "join_w1_partition_first_m50", "join_w1_resident_bucket_m50", "join_w1_sort_merge", "join_w1_hashed_loops_m50", "join_w1_engine_default",
    "join_w2_resident_bucket_m50", "join_w3_resident_bucket_bits", "join_w3_sort_merge_bits", "join_fk_inner_partition_first", "join_fk_inner_resident_bucket", "join_fk_inner_sort_merge",
]


def main() -> None:
    sf = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    spark = (
        SparkSession.builder.master(f"local[{os.environ.get('BENCH_CPUS', '8')}]").config("spark.sql.shuffle.partitions", "8")
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.driver.memory", "8g").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    workloads.QUERIES["join_w1_engine_default"](spark, sf).count()  # warm up
    took = {}
    for name in HEADLINE:
        t = time.perf_counter()
        workloads.QUERIES[name](spark, sf).write.format("noop").mode("overwrite").save()
        took[name] = round(time.perf_counter() - t, 3)
    print(json.dumps({"metric": "total_time", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": sf}))
    spark.stop()


if __name__ == "__main__":
    main()
