"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; one JSON line."""

from __future__ import annotations

import json
import os
import sys
import time

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))

NAMES = (
    "urgent_orders_plain", "urgent_orders_semijoin", "urgent_orders_filter", "urgent_orders_two_way", "urgent_orders_planned", "near_one_plain",
    "near_one_filter", "near_one_planned", "labelled_docs_plain", "labelled_docs_filter", "chain_region_to_lineitem", "methods_grid",
)


def main() -> None:
    from pyspark.sql import SparkSession

    from sitejoin import registry

    sf = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    conf = {"spark.sql.shuffle.partitions": "8", "spark.driver.memory": "8g", "spark.ui.enabled": "false", "spark.sql.session.timeZone": "UTC", "spark.ui.showConsoleProgress": "false"}
    spark = SparkSession.builder.master(f"local[{os.environ.get('BENCH_CPUS', '8')}]").config(map=conf).getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    took = {}
    for name in NAMES:
        registry.QUERIES[name](spark, sf).write.format("noop").mode("overwrite").save()  # warm-up, as sessions are set up first
        began = time.time()
        registry.QUERIES[name](spark, sf).write.format("noop").mode("overwrite").save()
        took[name] = round(time.time() - began, 3)
    print(json.dumps({"metric": "total_wall_time", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": os.path.basename(sf)}))


if __name__ == "__main__":
    main()
