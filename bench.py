"""Headline timings; prints one JSON line."""

from __future__ import annotations

import json
import os
import sys
import time

from pyspark.sql import SparkSession

from pathmetric.plans import workloads as w
from pathmetric.plans.catalog import QUERIES

#: Registered queries that are timed as they stand.
TIMED = ["weekly_walks_summary", "part_paths_summary", "tours_summary", "text_walks_summary", "exact_topk_frechet", "exact_topk_pruned_frechet", "exact_topk_hausdorff", "box_candidates", "cell_candidates", "embedding_topk", "asof_latest_order"]


def main() -> None:
    sf_dir, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .config("spark.driver.memory", os.environ.get("BENCH_MEMORY", "8g"))
        .config("spark.sql.shuffle.partitions", "16")
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    took: dict[str, float] = {}
    w.run(QUERIES["seed_split_counts"](spark, sf_dir))  # warm-up
    for name in TIMED:
        began = time.time()
        w.run(QUERIES[name](spark, sf_dir))
        took[name] = round(time.time() - began, 3)
        print(name, took[name], file=sys.stderr, flush=True)
    parts = [
        lambda: w.query_time(spark, sf_dir, sizes=(1000, 5000, 20_000), measures=("frechet",), variants=("full", "no_memory"), approximate_upto=5000),
        lambda: w.all_pairs_cost(spark, sf_dir),
        lambda: w.training_time(spark, sf_dir, epochs=3, seeds=200, variants=("full", "no_memory"), embed_paths=20_000),
        lambda: w.query_time(spark, sf_dir, sizes=(5000,), measures=("hausdorff", "erp", "dtw"), variants=("full",), approximate_upto=0),
        lambda: w.index_time(spark, sf_dir, sizes=(5000,)),
        lambda: w.query_time(spark, sf_dir, sizes=(200_000,), measures=("frechet",), variants=("full",), approximate_upto=0),
    ]
    more, deadline = [], time.time() + float(os.environ.get("BENCH_SECONDS", "150"))
    for part in parts:
        began = time.time()
        if began < deadline:  # workloads come after the timed queries and stop at a bound
            more += part()
            print(f"{time.time() - began:.1f} s", file=sys.stderr, flush=True)
    rates = {f"{k}/{name}": round(v, 5) for k, name, v in more}
    total = round(sum(took.values()), 3)
    print(json.dumps({"metric": "headline queries", "value": total, "unit": "sec", "queries": took, "workloads": rates, "sf": os.path.basename(sf_dir.rstrip("/")).removeprefix("sf")}))
    sys.stdout.flush()


if __name__ == "__main__":
    main()
