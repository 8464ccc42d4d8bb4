"""Times the headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS] and prints one JSON line.

A run's time leaves conversion, input and output out, as the studied measurements do; databases are prepared once, before. After a warm-up each miner runs
three times (once when $BENCH_SECONDS are over), and means and spreads are printed. ``curves`` has one run of five systems at each of several thresholds.
"""

from __future__ import annotations

import json
import os
import sys
import time

from pyspark.sql import SparkSession

from itemsmith.plans import baselines, miners
from itemsmith.sources.transactions import DATABASES

#: (database, least support) of each run, and the miners that run on it.
RUNS = [
    ("customer_part_names", "0.10", ("tree", "tree_table16", "bitmap", "growth")),
    ("customer_part_names", "0.20", ("tree", "tree_host", "bitmap", "scan", "trie")),
    ("order_profile", "0.01", ("tree", "bitmap", "scan", "scan_serial", "trie", "growth", "growth_grouped")),
    ("order_brands", "0.001", ("tree", "tree_host", "bitmap", "scan", "growth")),
    ("order_parts", "0.0001", ("tree", "tree_host", "bitmap", "scan", "trie", "growth")),
    ("customer_parts", "0.003", ("tree", "tree_vertical", "tree_host", "bitmap_vertical", "scan", "trie", "growth")),
    ("doc_words", "0.40", ("tree", "bitmap", "scan", "growth")),
    ("embedding_signs", "0.25", ("tree", "bitmap", "scan", "growth")),
    ("hour_users", "0.02", ("tree", "bitmap", "growth")),
]
#: Thresholds of the curves, and the systems that are compared along them.
CURVES = {"customer_parts": ("0.003", "0.005", "0.01"), "customer_part_names": ("0.20", "0.30", "0.50"), "order_parts": ("0.0001", "0.0005", "0.001")}
SYSTEMS = ("tree", "bitmap", "tree_host", "scan", "trie")
MINERS = {
    "tree": miners.mine_prefix_tree,
    "tree_table16": lambda db, s, **o: miners.mine_prefix_tree(db, s, counter="table16", **o),
    "tree_host": lambda db, s, **o: miners.mine_prefix_tree(db, s, counter="codegen", **o),
    "tree_vertical": lambda db, s, **o: miners.mine_prefix_tree(db, s, pair_strategy="vertical", **o),
    "bitmap": miners.mine_bitmap_itemsets,
    "bitmap_vertical": lambda db, s, **o: miners.mine_bitmap_itemsets(db, s, pair_strategy="vertical", **o),
    "scan": baselines.mine_horizontal_scan,
    "scan_serial": lambda db, s, **o: baselines.mine_horizontal_scan(db, s, partitions=1, **o),
    "trie": baselines.mine_transaction_trie,
    "growth": baselines.mine_pattern_growth,
    "growth_grouped": lambda db, s, **o: baselines.mine_pattern_growth(db, s, impl="grouped", **o),
}


def main() -> None:
    sf_dir, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.ui.enabled", "false")
        .config("spark.driver.memory", "8g").config("spark.checkpoint.dir", os.environ.get("BENCH_CHECKPOINT", "/tmp/itemsmith-bench")).getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    began, limit = time.perf_counter(), float(os.environ.get("BENCH_SECONDS", "600"))
    miners.mine_prefix_tree(DATABASES["order_brands"](spark, sf_dir), "0.01").frame.count()  # warm-up
    times, mining, spread, sizes, prepared = {}, {}, {}, {}, {}
    for db, support, names in RUNS:
        data = DATABASES[db](spark, sf_dir).persist()
        start = time.perf_counter()
        ready = miners.prepare(data, support)
        prepared[f"{db}__{support}"] = round(time.perf_counter() - start, 3)
        for name in names:
            key, walls, totals = f"{name}__{db}__{support}", [], []
            while not walls or len(walls) < 3 and time.perf_counter() - began < limit:
                start = time.perf_counter()
                result = MINERS[name](data, support, ready=ready)
                sizes[key] = result.frame.count()
                walls.append(time.perf_counter() - start)
                totals.append(result.timings.total)
            mean = sum(totals) / len(totals)
            times[key], mining[key] = round(sum(walls) / len(walls), 3), round(mean, 3)
            spread[key] = round((max(totals) - min(totals)) / mean, 3) if len(totals) > 1 else None
            print(key, times[key], mining[key], spread[key], sizes[key], file=sys.stderr, flush=True)
        spark.catalog.clearCache()
    curves = {}
    for db, supports in CURVES.items():
        data = DATABASES[db](spark, sf_dir).persist()
        for support in supports:
            if time.perf_counter() - began > 1.5 * limit:
                break
            ready = miners.prepare(data, support)
            for name in SYSTEMS:
                t = MINERS[name](data, support, ready=ready).timings
                curves[f"{name}__{db}__{support}"] = {k: round(getattr(t, k), 3) for k in ("total", "transfer", "candidate", "counting")}
        spark.catalog.clearCache()
    ratios = {}
    for db, support, names in RUNS:
        base = mining.get(f"tree__{db}__{support}")
        for name in names:
            if base and name != "tree":
                ratios[f"{name}/tree__{db}__{support}"] = round(mining[f"{name}__{db}__{support}"] / base, 2)
    print(json.dumps({
        "metric": "seconds of all mining runs (mean of three, databases prepared before)", "value": round(sum(times.values()), 3), "unit": "sec", "queries": times, "mining_only": mining,
        "spread": spread, "preparation": prepared, "ratios": ratios, "curves": curves, "itemsets": sizes, "sf": sf_dir.rsplit("sf", 1)[-1],
    }))


if __name__ == "__main__":
    main()
