"""Runs the headline queries and prints one JSON line."""

import json
import os
import sys
import time

from pyspark.sql import SparkSession

from linkrules import registry
from linkrules.operators import linking as L
from linkrules.plans.settings import PAGE_ITEMS, PAGE_RULES
from linkrules.sources.tables import page_profiles

HEADLINE = ["rel_agg_rollup", "rel_win_frame", "a16_days", "st_tumbling", "b4_similar_values_balance", "b4_similar_values_title", "b12_rules_customer", "b12_rules_pages_canonical", "c18_link_customer"]


def link_pages(spark: SparkSession, folder: str):
    """The whole linker on the pages, with the prunes on."""
    return L.link(page_profiles(spark, folder), PAGE_RULES, PAGE_ITEMS, near_only=True)


def main() -> None:
    folder = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    spark = (
        SparkSession.builder.master(f"local[{os.environ.get('BENCH_CPUS', '8')}]")
        .config("spark.sql.shuffle.partitions", "16")
        .config("spark.driver.memory", "12g")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    queries, times = registry.queries() | {"linker_pages_pruned": link_pages}, {}
    for name in [*HEADLINE, "linker_pages_pruned"]:
        began = time.time()
        queries[name](spark, folder).write.format("noop").mode("overwrite").save()
        times[name] = round(time.time() - began, 2)
        print(name, times[name], file=sys.stderr, flush=True)
    print(json.dumps({"metric": "headline queries, total", "value": round(sum(times.values()), 2), "unit": "sec", "queries": times, "sf": os.path.basename(folder.rstrip("/")).removeprefix("sf")}))


if __name__ == "__main__":
    main()
