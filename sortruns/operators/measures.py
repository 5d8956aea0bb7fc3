"""Measures of runs: counts, lengths, segments, disorder, validity, merge cost."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..sources.folders import stored
from .generate import with_out_pos
from .merge import merge_cost

#: Records of a run whose order a task checks at once.
BLOCK = 100_000


def n_runs(runs: DataFrame) -> DataFrame:
    return runs.groupBy("sorter_id").agg(F.countDistinct("run_id").alias("n_runs"), F.count(F.lit(1)).alias("n_records"))


def n_runs_of(counts: DataFrame) -> DataFrame:
    """The same of runs that were generated as counts."""
    return counts.groupBy("sorter_id").agg(F.count(F.lit(1)).alias("n_runs"), F.sum("n_records").alias("n_records"))


def avg_run_len_rel(runs: DataFrame, memory: int) -> DataFrame:
    """Average run length in memories per stream; a single run is unbounded and has no figure."""
    d = n_runs(runs)
    one = F.col("n_runs") == 1
    return d.withColumn("avg_run_len_rel", F.when(~one, F.round(F.col("n_records") / (F.col("n_runs") * memory), 6))).withColumn("unbounded", one)


def run_lengths(runs: DataFrame) -> DataFrame:
    return runs.groupBy("sorter_id", "run_id").agg(F.count(F.lit(1)).alias("length"))


def length_distribution(runs: DataFrame) -> DataFrame:
    quantiles = [F.percentile_approx("length", q, 10_000).alias(n) for q, n in ((0.1, "p10"), (0.5, "median"), (0.9, "p90"))]
    return run_lengths(runs).groupBy("sorter_id").agg(F.count(F.lit(1)).alias("runs"), F.min("length").alias("least"), F.avg("length").alias("average"), F.max("length").alias("most"), *quantiles)


def segment_profile(runs: DataFrame) -> DataFrame:
    return runs.groupBy("sorter_id").pivot("segment", ["low", "in_low", "in_up", "up"]).count().fillna(0)


def order_profile(df: DataFrame) -> DataFrame:
    """Disorder of streams (sorter_id, arrival, key): natural runs, rises, falls, ties, correlation."""
    w = Window.partitionBy("sorter_id").orderBy("arrival")
    before = F.lag("key").over(w)
    step = F.when(F.col("key") > before, 1).when(F.col("key") < before, -1).when(F.col("key") == before, 0)
    d = df.withColumn("step", step)
    return d.groupBy("sorter_id").agg(
        F.count(F.lit(1)).alias("n"), (F.count_if(F.col("step") < 0) + 1).alias("natural_runs"), F.count_if(F.col("step") > 0).alias("ups"),
        F.count_if(F.col("step") < 0).alias("downs"), F.count_if(F.col("step") == 0).alias("ties"), F.round(F.corr("key", "arrival"), 6).alias("correlation"),
    )


def validate(runs: DataFrame, source: DataFrame) -> DataFrame:
    """One row of counts that are all zero for valid runs, and the number of records.

    unsorted: steps down inside a run; overlaps: segments that reach under the one before; missing and
    extra: records (arrival, key) by which the runs and their source differ. Runs are made once and kept as files;
    long ones are checked in blocks, and where blocks meet.
    """
    runs = stored(runs.select("sorter_id", "run_id", "segment", "seg_rank", "seg_pos", "key", "arrival"))
    run = ["sorter_id", "run_id"]
    rows = with_out_pos(runs).withColumn("block", F.floor(F.col("out_pos") / BLOCK))
    steps = rows.withColumn("before", F.lag("key").over(Window.partitionBy(*run, "block").orderBy("out_pos")))
    blocks = steps.groupBy(*run, "block").agg(F.count_if(F.col("before") > F.col("key")).alias("down"), F.count(F.lit(1)).alias("n"), F.min_by("key", "out_pos").alias("first"), F.max_by("key", "out_pos").alias("last"))
    border = F.lag("last").over(Window.partitionBy(*run).orderBy("block")) > F.col("first")
    order = blocks.withColumn("border", border).agg((F.coalesce(F.sum("down"), F.lit(0)) + F.count_if("border")).alias("unsorted"), F.coalesce(F.sum("n"), F.lit(0)).alias("n"))
    spans = runs.groupBy(*run, "seg_rank").agg(F.min("key").alias("least"), F.max("key").alias("most"))
    v = Window.partitionBy(*run).orderBy("seg_rank")
    overlaps = spans.withColumn("reach", F.max("most").over(v.rowsBetween(Window.unboundedPreceding, -1))).agg(F.count_if(F.col("reach") > F.col("least")).alias("overlaps"))
    both = runs.select("arrival", "key", F.lit(1).alias("side")).unionByName(source.select("arrival", "key", F.lit(-1).alias("side")))
    surplus = both.groupBy("arrival", "key").agg(F.sum("side").alias("side"))
    count = lambda c: F.coalesce(F.sum(F.greatest(c, F.lit(0))), F.lit(0)).cast("long")
    differ = surplus.agg(count(-F.col("side")).alias("missing"), count(F.col("side")).alias("extra"))
    return order.crossJoin(overlaps).crossJoin(differ).select("n", "unsorted", "overlaps", "missing", "extra")


def timed(df: DataFrame) -> float:
    """Seconds to produce all rows."""
    began = time.perf_counter()
    df.write.format("noop").mode("overwrite").save()
    return time.perf_counter() - began


def speedup(baseline: float, proposal: float) -> float:
    return baseline / proposal


def merge_costs(runs: DataFrame, fan_ins: list[int | None]) -> DataFrame:
    """Passes, records moved and openings of merging these runs, by fan-in (0 stands for one pass)."""
    d = runs.agg(F.countDistinct("sorter_id", "run_id").alias("r"), F.count(F.lit(1)).alias("n")).first()
    rows = [(f or 0, *merge_cost(d["r"], f, d["n"]).values()) for f in fan_ins]
    return runs.sparkSession.createDataFrame(rows, "fan_in int, passes long, moved long, opens long")
