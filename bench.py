"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

from __future__ import annotations

import json
import os
import time

from pyspark.sql import SparkSession

from pairdist.operators import methods, search, tiling
from pairdist.plans import cost, experiments as X, planner
from pairdist.sources.tables import drain

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")


def main() -> None:
    spark = (
        SparkSession.builder.master(f"local[{os.environ.get('BENCH_CPUS', '8')}]")
        .config("spark.sql.shuffle.partitions", os.environ.get("BENCH_CPUS", "8"))
        .config("spark.driver.memory", "8g")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    words = {kb: X.words(spark, SF_DIR, kb).cache() for kb in (10, 100)}
    sizes = {kb: w.count() for kb, w in words.items()}
    drain(methods.prefix_pairs(words[10].limit(50), 1))  # starts the Python workers
    plans = {
        "sequential_10kb": lambda: methods.sequential_pairs(words[10]),
        "round_robin_10kb_r4": lambda: methods.round_robin_pairs(words[10], 4, 2),
        "prefix_10kb_p1_r4": lambda: methods.prefix_pairs(words[10], 1, 4, 2),
        "prefix_10kb_p4_r4": lambda: methods.prefix_pairs(words[10], 4, 4, 2),
        "adaptive_10kb": lambda: methods.adaptive_pairs(words[10], planner.prefix_blocks(words[10], 100)),
        "native_10kb": lambda: methods.native_pairs(words[10]),
        "tiled_10kb": lambda: tiling.tiled_pairs(words[10], blocks=4),
        "native_100kb": lambda: methods.native_pairs(words[100]),
        "tiled_100kb_hist": lambda: tiling.tiled_pairs(words[100], blocks=4, sink="histogram"),
        "threshold_10kb_k1": lambda: search.threshold_pairs(words[10], 1),
        "memo_cells_100kb_p1": lambda: cost.memo_cells_closed(words[100], 1),
    }
    seconds = {}
    for name, plan in plans.items():
        began = time.perf_counter()
        drain(plan())
        seconds[name] = round(time.perf_counter() - began, 3)
    cells = {f"p{p}": cost.memo_cells_closed(words[10], p).first()["memo_cells"] for p in (1, 2, 3, 4)}
    full = cost.string_stats(words[10]).first()["full_cells"]
    print(
        json.dumps(
            {"metric": "all-pairs edit distance, seconds of all headline queries", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": SF_DIR.rsplit("sf", 1)[-1], "strings": sizes, "memo_cells_10kb": cells, "full_cells_10kb": full}
        )
    )
    spark.stop()


if __name__ == "__main__":
    main()
