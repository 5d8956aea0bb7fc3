"""Prints one JSON line with seconds of the headline queries and of the run-generation experiments.

BENCH_SF_DIR and BENCH_CPUS set the tables and cores. Times are the median of three after one warm-up;
run counts, run lengths and merge passes stand beside them, since seek costs don't show on cached disks.
"""

from __future__ import annotations

import json
import os
import sys
import tempfile
import time
from statistics import median

ROOT = os.path.dirname(os.path.abspath(__file__))
os.environ["PYTHONPATH"] = os.pathsep.join([ROOT, *filter(None, [os.environ.get("PYTHONPATH")])])
sys.path.insert(0, ROOT)

from pyspark.sql import SparkSession  # noqa: E402

from sortruns.plans.experiments import named_cells, observe, time_grid  # noqa: E402
from sortruns.queries import QUERIES  # noqa: E402

D = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "4")
#: Streams of the timed sorts, whatever the cores, so that run counts compare.
STREAMS = 4
HEADLINE = ("flagship_sort", "exact_sort_orders", "range_merge", "merge_tree_F10", "concat_merge", "scenario_union_of_joins", "scenario_anticorrelated", "J_sort_merge", "A_hash_aggregate")


def once(spark: SparkSession, f) -> float:
    began = time.perf_counter()
    f(spark, D).write.format("noop").mode("overwrite").save()
    return time.perf_counter() - began


def main() -> None:
    spark = SparkSession.builder.master(f"local[{CPUS}]").config("spark.sql.shuffle.partitions", str(2 * int(CPUS))).config("spark.driver.memory", "8g").config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    seconds = {}
    for name in HEADLINE:
        once(spark, QUERIES[name])
        seconds[name] = round(median(once(spark, QUERIES[name]) for _ in range(3)), 3)
    lineitem = spark.read.parquet(f"{D}/lineitem.parquet")
    m = max(20, lineitem.count() // 300)
    lengths = observe(lineitem, m, 20, named_cells(m), noise_ranks=m // 100).collect()
    table = {f"{r['setup']}/{r['input']}": r["avg_run_len_rel"] if not r["unbounded"] else "one run" for r in lengths}
    grid = []
    n, m = 600_000, 3_000
    with tempfile.TemporaryDirectory() as folder:
        time_grid(spark, "random", [20_000], [m], f"{folder}/warm-up", partitions=STREAMS)
        for batch in (0.0, 0.02):  # record by record, and in batches of 2 % of the memory
            for shape in ("random", "mixed", "reverse"):
                grid += time_grid(spark, shape, [n], [m], f"{folder}/a", partitions=STREAMS, batch=batch)
            for memory in (300, 30_000):
                grid += time_grid(spark, "mixed", [n], [memory], f"{folder}/b", partitions=STREAMS, batch=batch)
            for sections in (2, 10, 50):  # sections of many memories each, as the method needs
                grid += time_grid(spark, "alternating", [n], [300], f"{folder}/c", sections, partitions=STREAMS, batch=batch)
            for g in grid:
                g.setdefault("batch", batch)
    for g in grid:
        for k in ("avg_run_len_rel", "run_generation_s", "total_s", "native_s", "speedup"):
            g[k] = round(g[k], 3)
        g["records_per_s"] = round(g["records_per_s"])
    speedups = {f"{g['shape']}/{g['sections']}/m{g['m']}/batch{g['batch']}": g["speedup"] for g in grid if g["method"] == "dual_heap"}
    print(json.dumps({"metric": "headline queries, total seconds", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": os.path.basename(D.rstrip("/")).removeprefix("sf"), "run_lengths": table, "speedups": speedups, "grid": grid}))
    spark.stop()


if __name__ == "__main__":
    main()
