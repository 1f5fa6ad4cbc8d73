"""Headline queries over $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

from __future__ import annotations

import json
import os
import time

from pyspark.sql import SparkSession

from tallygrid.experiments import COMPARED, at_space
from tallygrid.operators.geometric import GeometricBitmap
from tallygrid.operators.sketch import sketch
from tallygrid.plans.planning import PAPER_N
from tallygrid.queries import Q
from tallygrid.sources.tables import paper_size

HEADLINE = (
    "exact_distinct_multi", "occupancy_lineitem_order", "occupancy_by_day", "occupancy_by_month_region", "occupancy_merge_years",
    "multires", "trail_registers", "trail_registers_truncated", "geometric_averaged", "k_min_sample", "kth_min_log", "level_sample",
    "lattice_all_nodes", "lattice_travelling", "error_ladder", "stream_daily",
)


def paper_methods() -> dict:
    """The published run: all ids of its number, 100 KB per method, and many hash functions at the least published number."""
    return {f"paper_{name}_100kb": at_space(name, 100, PAPER_N) for name in COMPARED if name != "geometric_copies"} | {"paper_copies_1250": GeometricBitmap(1_250)}


def main() -> None:
    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").appName("bench").config("spark.ui.enabled", "false")
        .config("spark.sql.shuffle.partitions", cpus).config("spark.sql.session.timeZone", "UTC")
        .config("spark.ui.showConsoleProgress", "false").config("spark.driver.memory", "8g").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    Q["occupancy_by_day"](spark, sf_dir).collect()
    took: dict[str, float] = {}

    def timed(name, make, runs=2) -> None:
        for _ in range(runs):  # the last run, with compiled code, counts
            began = time.perf_counter()
            make().write.format("noop").mode("overwrite").save()
            took[name] = round(time.perf_counter() - began, 3)

    for name in HEADLINE:
        timed(name, lambda name=name: Q[name](spark, sf_dir))
    ids = paper_size(spark)
    for name, method in paper_methods().items():
        timed(name, lambda method=method: sketch(ids, "id", method).estimate(), 1 if name == "paper_copies_1250" else 2)
    copies = took.pop("paper_copies_1250")  # the published slow method stands beside the total, as it does in the published figure
    total = round(sum(took.values()), 3)
    rate = round(PAPER_N / took["paper_occupancy_100kb"])
    print(json.dumps({"metric": "headline_queries_total", "value": total, "unit": "sec", "queries": took, "paper_occupancy_ids_per_sec": rate, "paper_copies_1250_sec": copies, "sf": sf_dir.rstrip("/").split("/sf")[-1]}))
    spark.stop()


if __name__ == "__main__":
    main()
