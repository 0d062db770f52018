"""Times the headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; one JSON line."""

from __future__ import annotations

import json
import os
import time

from pyspark.sql import SparkSession

from lockscope import catalogue

HEADLINE = [
    "w01_upgrade_pairs_by_part", "w01_upgrade_pairs_topk", "w01g_guarded_by_part", "w01a_feasible_orders", "w02_opposite_order_pairs", "w03_register_gap_pairs",
    "w04_missing_label_gaps", "w05_empty_item_gaps", "w07_cart_neighbour_pairs", "w08_address_pairs", "w09_enlarged_ranges", "w10_role_cube", "w14_funnel",
    "w16_wait_edges", "w16_two_cycles", "w17_wait_die", "m10_container_log", "m26_fine_verdicts",
]


def main() -> None:
    folder, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
    spark = SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.driver.memory", "12g").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    queries = catalogue.queries()
    took = {}
    for name in HEADLINE:
        began = time.time()
        queries[name](spark, folder).write.format("noop").mode("overwrite").save()
        took[name] = round(time.time() - began, 3)
    print(json.dumps({"metric": "headline_total", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": os.path.basename(folder.rstrip("/"))}))


if __name__ == "__main__":
    main()
