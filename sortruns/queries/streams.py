"""Streaming queries, run to the end of staged input, with SQL on the same final set."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..config import RunConfig, named
from ..functions.keys import cents
from ..operators.measures import validate
from ..operators.merge import range_merge, with_pos
from ..streaming.runs import RunMerger, staged, stream_runs
from ..sources.folders import scratch
from .base import query, stream, stream_sql, table
from .engine import RS_REPLAY


def _finished(spark: SparkSession, make, mode: str = "append") -> DataFrame:
    """The rows that a streaming DataFrame made by make(folder) has given once its input is used up, as written."""
    with scratch(spark) as folder, scratch(spark, keep=True) as out:
        rows = make(folder)
        schema = rows.schema
        # in complete mode the last micro-batch holds everything
        put = lambda batch, n: batch.write.mode("overwrite").parquet(f"{out}/{n if mode == 'append' else 0}-rows")
        rows.writeStream.foreachBatch(put).outputMode(mode).option("checkpointLocation", f"{folder}/checkpoint").trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(schema).parquet(f"{out}/*-rows")


def _events(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "events").select("event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id", "event_type", cents("value").alias("cents"))


EVENTS = "(SELECT *, CAST(round(value * 100) AS BIGINT) AS cents FROM events)"
VALUES = stream_sql("values")


def _ended(spark: SparkSession, rows: DataFrame) -> DataFrame:
    """rows of streams with a last row without a key for each, which ends it."""
    last = rows.agg(F.coalesce(F.max("arrival"), F.lit(0)).alias("last"))
    ends = rows.select("sorter_id").distinct().crossJoin(last).select("sorter_id", (F.col("last") + 1 + F.col("sorter_id")).alias("arrival"), F.lit(None).cast("long").alias("key"))
    return rows.unionByName(ends)


@query("ST_continuous_runs", RS_REPLAY.format(s=VALUES, m=50))
def _(spark, d):
    """One heap over eight micro-batches, record by record."""
    rows = stream(spark, d, "values").withColumn("sorter_id", F.lit(0))
    out = _finished(spark, lambda f: stream_runs(staged(spark, _ended(spark, rows), f, 8, "arrival"), RunConfig(50, "none"), "single_heap"))
    before = F.coalesce(F.sum("n").over(Window.orderBy("run_id").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))  # over the run directory only
    starts = out.groupBy("run_id").agg(F.count(F.lit(1)).alias("n")).withColumn("start", before)
    return out.join(starts, "run_id").select("run_id", (F.col("start") + F.col("seg_pos")).alias("released"), "key", "arrival")


@query("ST_two_heaps", f"WITH s AS ({VALUES}) SELECT row_number() OVER (ORDER BY key, arrival) - 1 AS pos, key, arrival FROM s")
def _(spark, d):
    """Two streams through two heaps and both buffers over eight micro-batches; their runs, merged."""
    rows = stream(spark, d, "values").withColumn("sorter_id", (F.col("arrival") % 2).cast("int"))
    cfg = RunConfig(200, buffer_share=0.2, release_batch=8)
    return range_merge(_finished(spark, lambda f: stream_runs(staged(spark, _ended(spark, rows), f, 8, "arrival"), cfg))).select("pos", "key", "arrival")


@query("ST_two_heaps_validity", f"WITH s AS ({VALUES}) SELECT count(*) AS n, CAST(0 AS BIGINT) AS unsorted, CAST(0 AS BIGINT) AS overlaps, CAST(0 AS BIGINT) AS missing, CAST(0 AS BIGINT) AS extra FROM s")
def _(spark, d):
    """Streams whose records come late, by up to 300 places: those too late for a run open the next one."""
    rows = stream(spark, d, "values").withColumn("sorter_id", F.lit(0))
    late = rows.withColumn("key", F.col("arrival") + F.pmod(F.xxhash64("arrival"), F.lit(300)))
    out = _finished(spark, lambda f: stream_runs(staged(spark, _ended(spark, late), f, 8, "arrival"), named("cfg2", 100, release_batch=4)))
    return validate(out, late)


@query("ST_watermark", f"SELECT epoch_us(time_bucket(INTERVAL 1 HOUR, ts)) AS hour, count(*) AS n FROM {EVENTS} GROUP BY 1")
def _(spark, d):
    """Hourly counts of events that arrive up to 20 minutes late; a last row far ahead closes all windows."""
    e = _events(spark, d).select("event_id", "ts")
    delayed = F.unix_micros("ts") + F.pmod(F.xxhash64("event_id"), F.lit(20 * 60 * 1_000_000))
    late = with_pos(e.select("ts", delayed.alias("key"), F.col("event_id").alias("arrival")), 8)
    late = late.select(F.col("arrival").alias("event_id"), "ts", F.col("pos").alias("place"))
    end = spark.sql("SELECT -1L AS event_id, TIMESTAMP '2100-01-01 00:00:00' AS ts, 1000000000L AS place")
    rows = late.unionByName(end)

    def make(folder):
        s = staged(spark, rows, folder, 6, "place").withWatermark("ts", "30 minutes")
        return s.groupBy(F.window("ts", "1 hour")).agg(F.count(F.lit(1)).alias("n")).select(F.unix_micros("window.start").alias("hour"), "n")

    return _finished(spark, make).where("hour < 4000000000000000")


@query("ST_tumbling", f"SELECT epoch_us(time_bucket(INTERVAL 1 HOUR, ts)) AS hour, event_type, count(*) AS n, CAST(sum(cents) AS BIGINT) AS cents FROM {EVENTS} GROUP BY ALL")
def _(spark, d):
    make = lambda f: staged(spark, _events(spark, d), f, 4, "event_id").groupBy(F.window("ts", "1 hour"), "event_type").agg(F.count(F.lit(1)).alias("n"), F.sum("cents").alias("cents")).select(F.unix_micros("window.start").alias("hour"), "event_type", "n", "cents")
    return _finished(spark, make, "complete")


@query("ST_sliding", f"SELECT epoch_us(h + INTERVAL (-30 * k) MINUTE) AS start, count(*) AS n FROM (SELECT time_bucket(INTERVAL 30 MINUTE, ts) AS h FROM {EVENTS}), range(2) r(k) GROUP BY 1")
def _(spark, d):
    make = lambda f: staged(spark, _events(spark, d), f, 4, "event_id").groupBy(F.window("ts", "1 hour", "30 minutes")).agg(F.count(F.lit(1)).alias("n")).select(F.unix_micros("window.start").alias("start"), "n")
    return _finished(spark, make, "complete")


@query("ST_sessions", f"WITH g AS (SELECT user_id, ts, event_id, CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts, event_id) < 36000000000 THEN 0 ELSE 1 END AS new FROM {EVENTS}), s AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS k FROM g) SELECT user_id, epoch_us(min(ts)) AS start, count(*) AS n FROM s GROUP BY user_id, k")
def _(spark, d):
    def make(folder):
        s = staged(spark, _events(spark, d), folder, 4, "event_id")
        return s.groupBy(F.session_window("ts", "10 hours"), "user_id").agg(F.count(F.lit(1)).alias("n")).select("user_id", F.unix_micros("session_window.start").alias("start"), "n")

    return _finished(spark, make, "complete")


@query("ST_interval_join", f"SELECT c.event_id AS click, p.event_id AS purchase FROM {EVENTS} c JOIN {EVENTS} p ON c.user_id = p.user_id AND c.event_type = 'click' AND p.event_type = 'purchase' AND p.ts BETWEEN c.ts AND c.ts + INTERVAL 6 HOUR")
def _(spark, d):
    """Clicks with the user's purchases of the next six hours, as a join of two streams with bounded state."""

    def make(folder):
        side = lambda kind, name: staged(spark, _events(spark, d).where(F.col("event_type") == kind), f"{folder}/{kind}", 3, "event_id").select(F.col("event_id").alias(name), F.col("ts").alias(f"{name}_ts"), F.col("user_id").alias(f"{name}_user")).withWatermark(f"{name}_ts", "1 hour")
        within = F.expr("click_user = purchase_user AND purchase_ts BETWEEN click_ts AND click_ts + INTERVAL 6 HOURS")
        return side("click", "click").join(side("purchase", "purchase"), within).select("click", "purchase")

    return _finished(spark, make)


@query("ST_deduplicate", f"SELECT event_id FROM {EVENTS}")
def _(spark, d):
    """Every event comes twice; the second copy is dropped within the watermark."""

    def make(folder):
        e = _events(spark, d).select("event_id", "ts")
        return staged(spark, e.unionAll(e), folder, 4, "event_id").withWatermark("ts", "1 hour").dropDuplicatesWithinWatermark(["event_id"]).select("event_id")

    return _finished(spark, make)


@query("ST_merging_sink", f"WITH s AS ({VALUES}) SELECT row_number() OVER (ORDER BY key, arrival) - 1 AS pos, key, arrival FROM s")
def _(spark, d):
    """Runs of micro-batches merged by level as they come, and what is left of them merged at the end."""
    with scratch(spark) as folder, scratch(spark, keep=True) as out:
        rows = staged(spark, stream(spark, d, "values"), folder, 9, "arrival")
        merger = RunMerger(f"{out}/runs", 4)
        rows.writeStream.foreachBatch(merger).option("checkpointLocation", f"{folder}/checkpoint").trigger(availableNow=True).start().awaitTermination()
    return range_merge(merger.runs(spark)).select("pos", "key", "arrival")
