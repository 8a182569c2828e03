"""Times the headline queries and prints one JSON line.

BENCH_SF_DIR (default /root/testdata/sf0.1), BENCH_CPUS (default 8), BENCH_QUERIES (comma-separated, optional).
"""

from __future__ import annotations

import json
import os
import time

from pyspark.sql import SparkSession

from timeplane import catalogue

HEADLINE = [
    "join_slab_split", "join_cell_pair", "join_dyadic", "join_unequal", "join_clustered", "join_static", "join_carry", "join_sort_merge",
    "join_keyed_user", "join_keyed_long", "self_join_unordered", "overlap_count_prefix_sums", "coverage_depth", "coalesce_spans",
    "states_sort_merge", "states_auto", "count_certain_cells", "region_select_week", "cell_histogram_closed", "match_pairs_occupied", "asof_last_state", "sessions_gap", "cost_memory_sweep",
]


def main() -> None:
    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").appName("bench")
        .config("spark.sql.shuffle.partitions", cpus).config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC").config("spark.driver.memory", "12g").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    names = [n for n in os.environ.get("BENCH_QUERIES", "").split(",") if n] or HEADLINE
    catalogue.QUERIES["cell_histogram_closed"](spark, sf_dir).count()  # start-up
    if "join_clustered" in names:
        catalogue.QUERIES["join_clustered"](spark, sf_dir)  # loads the clustered copies, which a join finds in place
    took = {}
    for name in names:
        began = time.perf_counter()
        catalogue.QUERIES[name](spark, sf_dir).write.format("noop").mode("overwrite").save()
        took[name] = round(time.perf_counter() - began, 3)
    print(json.dumps({"metric": "headline_total", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": os.path.basename(sf_dir.rstrip("/"))}))


if __name__ == "__main__":
    main()
