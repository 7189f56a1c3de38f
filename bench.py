"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]: one JSON line."""

import json
import os
import time

from pyspark.sql import SparkSession

from refmonitor import workloads

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "4")


def main() -> None:
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]").appName("bench").config("spark.sql.shuffle.partitions", CPUS).config("spark.ui.enabled", "false")
        .config("spark.sql.session.timeZone", "UTC").config("spark.driver.memory", "5g").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    queries = workloads.queries()
    for base in workloads.BENCHED:  # compile and warm up
        queries[base](spark, SF_DIR).write.format("noop").mode("overwrite").save()
    took = {}
    for base in workloads.BENCHED:
        for name in (base, *[f"{base}__{v}" for v in workloads.SAME_STATE]):
            began = time.time()
            queries[name](spark, SF_DIR).write.format("noop").mode("overwrite").save()
            took[name] = round(time.time() - began, 3)
            spark.catalog.clearCache()
        began = time.time()
        workloads.with_full_check(spark, SF_DIR, base).write.format("noop").mode("overwrite").save()
        took[f"{base}__full_check"] = round(time.time() - began, 3)
    print(json.dumps({"metric": "monitored sessions", "value": round(sum(took[b] for b in workloads.BENCHED), 3), "unit": "sec", "queries": took, "sf": SF_DIR.rstrip("/").rsplit("sf", 1)[-1]}))
    spark.stop()


if __name__ == "__main__":
    main()
