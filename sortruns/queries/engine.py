"""Queries of run generation, storage, merging and measures."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..config import PLACEMENTS, RELEASES, RunConfig, named
from ..functions import theory
from ..functions.arrival import IDS, SHAPES, concatenated, digest, noisy, scaled, worked15
from ..functions.keys import cents
from ..operators import kway
from ..operators import measures as q
from ..operators import merge as mg
from ..operators import runstore as rs
from ..operators.generate import exact_sort, generate_runs, with_out_pos
from ..operators.heaps import dual_heap
from ..plans.planner import adaptive_sort, pointer_sort
from ..sources.folders import scratch, stored
from .base import query, ranked, ranked_sql, stream, stream_sql, table
from .replays import replay

ORDERS = stream_sql("orders")


def _trace(runs: DataFrame) -> DataFrame:
    return runs.select("run_id", "segment", F.col("seg_pos").cast("int").alias("seg_pos"), "key")


def _gold(*runs: dict[str, list[int]]) -> str:
    rows = [f"({r}, '{s}', {i}, CAST({k} AS BIGINT))" for r, segments in enumerate(runs) for s, keys in segments.items() for i, k in enumerate(keys)]
    return f"SELECT * FROM (VALUES {', '.join(rows)}) AS t(run_id, segment, seg_pos, key)"


# Traces of the worked example, derived by hand.
ONE = _gold({"up": [38, 39, 40, 50, 51, 52, 53, 54, 55, 56]}, {"up": [34, 35, 36, 37, 44]})
SIMPLE = _gold({"low": [40, 39, 38, 37, 36, 35, 34], "up": [50, 51, 52, 53, 54, 55, 56]}, {"low": [44]})
FULL = _gold({"low": [38, 37, 36, 35, 34], "in_low": [39, 40, 44], "in_up": [51, 50], "up": [52, 53, 54, 55, 56]})


@query("rs_example_trace", ONE)
def _(spark: SparkSession, d: str) -> DataFrame:
    return _trace(generate_runs(worked15(spark), RunConfig(6), "single_heap"))


@query("dh_simple_example_trace", SIMPLE)
def _(spark: SparkSession, d: str) -> DataFrame:
    return _trace(generate_runs(worked15(spark), RunConfig(10, "lookahead", lookahead=4, gap=0, release="alternate")))


TRACED = RunConfig(14, "both", lookahead=4, gap=4, release="alternate")


@query("dh_full_example_trace", f"SELECT run_id, segment, CAST(seg_pos AS INTEGER) AS seg_pos, key FROM ({replay(stream_sql('customer'), TRACED)})")
def _(spark: SparkSession, d: str) -> DataFrame:
    """The worked example's configuration over all balances of customers; a test holds the example itself."""
    return _trace(generate_runs(stream(spark, d, "customer"), TRACED))


# --- chunk-sorted and natural runs

CHUNK = """WITH s AS ({s}) SELECT CAST(arrival // {m} AS INTEGER) AS run_id,
  row_number() OVER (PARTITION BY arrival // {m} ORDER BY key, arrival) - 1 AS seg_pos, key, arrival FROM s"""
NATURAL = """WITH s AS ({s}), f AS (SELECT *, CASE WHEN lag(key) OVER (ORDER BY arrival) > key THEN 1 ELSE 0 END AS falls FROM s),
  g AS (SELECT *, CAST(sum(falls) OVER (ORDER BY arrival) AS INTEGER) AS run_id FROM f)
  SELECT run_id, count(*) AS length, min(key) AS least, max(key) AS most FROM g GROUP BY run_id"""


def _chunks(name: str, make, sql: str, m: int) -> None:
    @query(f"chunk_runs_{name}", CHUNK.format(s=sql, m=m))
    def _(spark: SparkSession, d: str) -> DataFrame:
        return generate_runs(make(spark, d), RunConfig(m), "chunk_sort").select("run_id", "seg_pos", "key", "arrival")


_chunks("orders", lambda s, d: stream(s, d, "orders"), ORDERS, 100)
_chunks("lineitem", lambda s, d: ranked(s, d, "random"), ranked_sql("random"), 1000)


def _natural(name: str) -> None:
    @query(f"natural_runs_{name}", NATURAL.format(s=stream_sql(name)))
    def _(spark: SparkSession, d: str) -> DataFrame:
        runs = generate_runs(stream(spark, d, name), RunConfig(3), "natural")
        return runs.groupBy("run_id").agg(F.count(F.lit(1)).alias("length"), F.min("key").alias("least"), F.max("key").alias("most"))


for _name in ("events", "part", "orders"):
    _natural(_name)


# --- theorems: run counts that follow from the number of records


def _many(spark: SparkSession, rows: DataFrame, cells: list[tuple[dict, RunConfig, str]]) -> DataFrame:
    """n_runs and n_records of the same stream under each configuration, all in one job."""
    names = list(cells[0][0])
    ids = spark.createDataFrame([(i, *[str(v) for v in c[0].values()]) for i, c in enumerate(cells)], "sorter_id int, " + ", ".join(f"{n} string" for n in names))
    rows = rows.repartition(int(spark.conf.get("spark.sql.shuffle.partitions")), "arrival")  # ranks come from one task
    copies = rows.crossJoin(F.broadcast(ids.select("sorter_id")))  # as many copies as cells, each a stream of its own
    runs = generate_runs(copies, cells[0][1], configs={i: (c[1], c[2]) for i, c in enumerate(cells)}, counts=True)
    return q.n_runs_of(runs).join(F.broadcast(ids), "sorter_id").select(*names, "n_runs", "n_records")


PAIRS = [(p, r) for p in PLACEMENTS for r in RELEASES]
PAIRS_SQL = "SELECT placement, release FROM (VALUES {}) p(placement), (VALUES {}) r(release)".format(", ".join(f"('{p}')" for p in PLACEMENTS), ", ".join(f"('{r}')" for r in RELEASES))


def _theorem_pairs(shape: str) -> None:
    @query(f"dh_{shape}", f"SELECT placement, release, CAST(1 AS BIGINT) AS n_runs, (SELECT count(*) FROM lineitem) AS n_records FROM ({PAIRS_SQL})")
    def _(spark: SparkSession, d: str) -> DataFrame:
        cells = [({"placement": p, "release": r}, RunConfig(240, placement=p, release=r), "dual_heap") for p, r in PAIRS]
        return _many(spark, ranked(spark, d, shape), cells)


_theorem_pairs("sorted")
_theorem_pairs("reverse")


@query("rs_sorted", "SELECT CAST(1 AS BIGINT) AS n_runs, count(*) AS n_records FROM events")
def _(spark: SparkSession, d: str) -> DataFrame:
    return q.n_runs(generate_runs(stream(spark, d, "events"), RunConfig(100), "single_heap")).drop("sorter_id")


@query("rs_reverse", "SELECT CAST(ceil(count(*) / 240.0) AS BIGINT) AS n_runs, count(*) AS n_records FROM lineitem")
def _(spark: SparkSession, d: str) -> DataFrame:
    return q.n_runs(generate_runs(ranked(spark, d, "reverse"), RunConfig(240), "single_heap")).drop("sorter_id")


@query("rs_reverse_lengths", f"WITH s AS ({ranked_sql('reverse')}) SELECT CAST(arrival // 240 AS INTEGER) AS run_id, count(*) AS length, max(key) AS most FROM s GROUP BY 1")
def _(spark: SparkSession, d: str) -> DataFrame:
    runs = generate_runs(ranked(spark, d, "reverse"), RunConfig(240), "single_heap")
    return runs.groupBy("run_id").agg(F.count(F.lit(1)).alias("length"), F.max("key").alias("most"))


def _alternating(name: str, method: str) -> None:
    """Average run length of alternating sections within a section of the predicted one."""

    @query(f"{name}_alternating_len", "SELECT count(*) AS n_records, true AS as_predicted FROM lineitem")
    def _(spark: SparkSession, d: str) -> DataFrame:
        runs = generate_runs(ranked(spark, d, "alternating", 20), RunConfig(100), method)
        n = q.n_runs(runs)
        k = F.col("n_records") / 20
        want = k if method == "dual_heap" else theory.alternating_average(k, F.lit(100))
        near = F.abs(F.col("n_records") / F.col("n_runs") - want) <= (k * 0.15 if method == "dual_heap" else 0.1 * want)
        return n.select("n_records", near.alias("as_predicted"))


_alternating("rs", "single_heap")
_alternating("dh", "dual_heap")

# --- exact replays of the sequential methods in recursive SQL

RS_REPLAY = """WITH RECURSIVE inp AS (SELECT arrival AS a, key AS k FROM ({s})),
 go(step, heap, run_id, key, arrival) AS (
  SELECT 0, (SELECT list_sort(list({{'t': 0, 'k': k, 'a': a}})) FROM inp WHERE a < {m}), 0, CAST(NULL AS BIGINT), CAST(NULL AS BIGINT)
  UNION ALL
  SELECT step + 1, CASE WHEN i.a IS NULL THEN heap[2:] ELSE
      list_sort(list_append(heap[2:], {{'t': heap[1].t + CASE WHEN i.k < heap[1].k THEN 1 ELSE 0 END, 'k': i.k, 'a': i.a}})) END,
    heap[1].t, heap[1].k, heap[1].a
  FROM go LEFT JOIN inp i ON i.a = {m} + step WHERE len(heap) > 0)
 SELECT CAST(run_id AS INTEGER) AS run_id, CAST(step - 1 AS BIGINT) AS released, key, arrival FROM go WHERE step > 0"""

DH_REPLAY = """WITH RECURSIVE inp AS (SELECT arrival AS a, key AS k FROM ({s})),
 go(step, nxt, low, up, nlow, nup, lo, hi, placed_up, gave_up, run, seg, key, arrival) AS (
  SELECT 0, 0, CAST([] AS STRUCT(k BIGINT, a BIGINT)[]), CAST([] AS STRUCT(k BIGINT, a BIGINT)[]), CAST([] AS STRUCT(k BIGINT, a BIGINT)[]), CAST([] AS STRUCT(k BIGINT, a BIGINT)[]),
    CAST(NULL AS BIGINT), CAST(NULL AS BIGINT), true, true, 0, CAST(NULL AS VARCHAR), CAST(NULL AS BIGINT), CAST(NULL AS BIGINT)
  UNION ALL
  SELECT step + 1, nxt2,
    CASE WHEN place = 'low' THEN list_sort(list_append(low2, {{'k': -ik, 'a': ia}})) ELSE low2 END,
    CASE WHEN place = 'up' THEN list_sort(list_append(up2, {{'k': ik, 'a': ia}})) ELSE up2 END,
    CASE WHEN place = 'nlow' THEN list_sort(list_append(nlow2, {{'k': -ik, 'a': ia}})) ELSE nlow2 END,
    CASE WHEN place = 'nup' THEN list_sort(list_append(nup2, {{'k': ik, 'a': ia}})) ELSE nup2 END,
    lo2, hi2, CASE WHEN ruled THEN place IN ('up', 'nup') ELSE placed_up END, gave2, run2, seg2, key2, arr2
  FROM (
   SELECT *, CASE WHEN ik IS NULL THEN NULL
      WHEN lo2 IS NULL THEN CASE WHEN len(up2) > 0 AND ik >= up2[1].k THEN 'up' WHEN len(low2) > 0 AND ik <= -low2[1].k THEN 'low' WHEN placed_up THEN 'low' ELSE 'up' END
      WHEN ik >= hi2 THEN 'up' WHEN ik <= lo2 THEN 'low'
      WHEN len(nup2) > 0 AND ik >= nup2[1].k THEN 'nup' WHEN len(nlow2) > 0 AND ik <= -nlow2[1].k THEN 'nlow' WHEN placed_up THEN 'nlow' ELSE 'nup' END AS place,
     ik IS NOT NULL AND (lo2 IS NULL OR (ik < hi2 AND ik > lo2)) AS ruled
   FROM (
    SELECT s.*, i.k AS ik, i.a AS ia, CASE WHEN i.a IS NULL THEN nxt ELSE nxt + 1 END AS nxt2 FROM (
     SELECT *,
      CASE WHEN act = 'switch' THEN nlow WHEN act = 'low' THEN low[2:] ELSE low END AS low2, CASE WHEN act = 'switch' THEN nup WHEN act = 'up' THEN up[2:] ELSE up END AS up2,
      CASE WHEN act = 'switch' THEN low ELSE nlow END AS nlow2, CASE WHEN act = 'switch' THEN up ELSE nup END AS nup2,
      CASE act WHEN 'switch' THEN NULL WHEN 'low' THEN -low[1].k WHEN 'up' THEN coalesce(lo, up[1].k) ELSE lo END AS lo2,
      CASE act WHEN 'switch' THEN NULL WHEN 'up' THEN up[1].k WHEN 'low' THEN coalesce(hi, -low[1].k) ELSE hi END AS hi2,
      CASE act WHEN 'low' THEN false WHEN 'up' THEN true ELSE gave_up END AS gave2, CASE WHEN act = 'switch' THEN run + 1 ELSE run END AS run2,
      CASE WHEN act IN ('low', 'up') THEN act END AS seg2, CASE act WHEN 'low' THEN -low[1].k WHEN 'up' THEN up[1].k END AS key2, CASE act WHEN 'low' THEN low[1].a WHEN 'up' THEN up[1].a END AS arr2
     FROM (SELECT *, CASE WHEN nxt < {m} AND lo IS NULL AND run = 0 THEN 'fill' WHEN len(low) = 0 AND len(up) = 0 THEN 'switch'
        WHEN len(low) > 0 AND len(up) > 0 THEN CASE WHEN gave_up THEN 'low' ELSE 'up' END WHEN len(up) > 0 THEN 'up' ELSE 'low' END AS act
       FROM go WHERE nxt < {m} AND run = 0 AND lo IS NULL OR len(low) + len(up) + len(nlow) + len(nup) > 0)
    ) s LEFT JOIN inp i ON i.a = nxt AND act <> 'switch')))
 SELECT CAST(run AS INTEGER) AS run_id, seg AS segment, key, arrival FROM go WHERE seg IS NOT NULL"""


@query("rs_random_orders", RS_REPLAY.format(s=ORDERS, m=100))
def _(spark: SparkSession, d: str) -> DataFrame:
    """One heap, record by record."""
    return _released(stream(spark, d, "orders"))


def _released(rows: DataFrame) -> DataFrame:
    runs = generate_runs(rows, RunConfig(100), "single_heap")
    before = F.coalesce(F.sum("n").over(Window.orderBy("run_id").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    starts = runs.groupBy("run_id").agg(F.count(F.lit(1)).alias("n")).withColumn("start", before)
    return runs.join(starts, "run_id").select("run_id", (F.col("start") + F.col("seg_pos")).alias("released"), "key", "arrival")


ALTERNATE = RunConfig(64, "none", placement="alternate", release="alternate")


@query("dh_alternate_release_orders", DH_REPLAY.format(s=ORDERS, m=64))
def _(spark: SparkSession, d: str) -> DataFrame:
    """Two heaps without buffers under alternating rules, record by record."""
    return generate_runs(stream(spark, d, "orders"), ALTERNATE).select("run_id", "segment", "key", "arrival")


# --- validity on every shape and method

METHODS = {
    "single": (RunConfig(240), "single_heap"),
    "dual": (RunConfig(240, buffer_share=0.2), "dual_heap"),
    "dual_simple": (RunConfig(240, "lookahead"), "dual_heap"),
    "dual_gap": (RunConfig(240, "gap", buffer_share=0.2), "dual_heap"),
    "dual_none": (RunConfig(240, "none"), "dual_heap"),
    "dual_one_stream": (RunConfig(240, buffer_share=0.2, gap_streams=1), "dual_heap"),
    "dual_early_gap": (RunConfig(240, buffer_share=0.2, gap_init="early"), "dual_heap"),
    "dual_no_separation": (RunConfig(240, buffer_share=0.2, separation=False), "dual_heap"),
    "single_batched": (RunConfig(240, release_batch=16), "single_heap"),
    "dual_batched": (RunConfig(240, release_batch=16), "dual_heap"),
    "chunk": (RunConfig(240), "chunk_sort"),
}


def _valid(name: str, shape: str) -> None:
    cfg, method = METHODS[name]

    @query(f"runs_valid_{name}_{shape}", f"WITH s AS ({ranked_sql(shape)}) SELECT count(*) AS n, count(*) FILTER (key IS NULL) AS unsorted, count(*) - count(key) AS overlaps, count(*) - count(DISTINCT arrival) AS missing, count(*) - count(DISTINCT key) AS extra FROM s")
    def _(spark: SparkSession, d: str) -> DataFrame:
        rows = stored(ranked(spark, d, shape))
        return q.validate(generate_runs(rows, cfg, method), rows)


for _m in METHODS:
    for _s in ("sorted", "reverse", "alternating", "random", "mixed") if _m in ("single", "dual", "chunk") else ("mixed",):
        _valid(_m, _s)


def _concat(shape: str) -> None:
    """Reading a run's segments in order is reading it sorted."""

    @query(f"run_concat_read_{shape}", f"WITH s AS ({ranked_sql(shape)}) SELECT count(*) AS n, CAST(sum(key) AS BIGINT) AS keys, count(*) AS in_order FROM s")
    def _(spark: SparkSession, d: str) -> DataFrame:
        rows = with_out_pos(generate_runs(ranked(spark, d, shape), named("cfg2", 240)))
        nth = F.row_number().over(Window.partitionBy("run_id").orderBy("key", "arrival")) - 1
        return rows.withColumn("nth", nth).agg(F.count(F.lit(1)).alias("n"), F.sum("key").alias("keys"), F.count_if(F.col("nth") == F.col("out_pos")).alias("in_order"))


for _s in SHAPES:
    _concat(_s)


@query("runs_descending_orders", f"WITH s AS ({ORDERS}) SELECT row_number() OVER (ORDER BY key DESC, arrival) - 1 AS pos, key FROM s")
def _(spark: SparkSession, d: str) -> DataFrame:
    """A falling target: runs of the negated key, merged."""
    runs = generate_runs(stream(spark, d, "orders"), RunConfig(100, ascending=False))
    n = int(spark.conf.get("spark.sql.shuffle.partitions"))
    return mg.with_pos(runs.withColumn("key", -F.col("key")), n).select("pos", (-F.col("key")).alias("key"))


@query("runs_string_keys", "SELECT count(*) AS n, count(DISTINCT c_name) AS keys, true AS in_order FROM customer")
def _(spark: SparkSession, d: str) -> DataFrame:
    rows = table(spark, d, "customer").select(F.col("c_custkey").alias("arrival"), F.col("c_name").alias("key"))
    rows = with_out_pos(generate_runs(rows, RunConfig(100, placement="median")))
    before = F.lag("key").over(Window.partitionBy("run_id").orderBy("out_pos"))
    return rows.withColumn("before", before).agg(F.count(F.lit(1)).alias("n"), F.countDistinct("key").alias("keys"), (F.count_if(F.col("before") > F.col("key")) == 0).alias("in_order"))


@query("heap_budget", "SELECT count(*) AS n, CAST(240 AS BIGINT) AS memory, true AS within FROM lineitem")
def _(spark: SparkSession, d: str) -> DataFrame:
    """The most records that heaps, look-ahead and gap buffer ever hold together."""
    cfg = RunConfig(240, buffer_share=0.2)

    def peak(batches):
        most = n = 0

        def look(t):
            nonlocal most
            most = max(most, t["lower"] + t["upper"] + t["gap"] + t["ahead"])

        rows = ((k, None) for b in batches for k in b["key"].to_pylist())
        for _ in dual_heap(rows, cfg, 1, look):
            n += 1
        yield pa.RecordBatch.from_pydict({"n": [n], "most": [most]})

    one = ranked(spark, d, "random").withColumn("s", F.lit(0)).repartition(4, "s").sortWithinPartitions("arrival").select("key")
    peaks = one.mapInArrow(peak, "n long, most long")
    return peaks.agg(F.sum("n").alias("n"), F.max("most").alias("most")).select("n", F.lit(240).cast("long").alias("memory"), (F.col("most") <= 240).alias("within"))


# --- merging

MERGED = f"WITH s AS ({ORDERS}) SELECT row_number() OVER (ORDER BY key, arrival) - 1 AS pos, key, arrival FROM s"


def _order_runs(spark: SparkSession, d: str) -> DataFrame:
    return generate_runs(stream(spark, d, "orders"), named("cfg3", 100))


def _tree(name: str, fan_in: int | None) -> None:
    @query(f"merge_tree_F{name}", MERGED)
    def _(spark: SparkSession, d: str) -> DataFrame:
        return mg.merge_tree(_order_runs(spark, d), fan_in)[0].select("pos", "key", "arrival")


for _n, _f in (("2", 2), ("4", 4), ("10", 10), ("all", None)):
    _tree(_n, _f)


@query("range_merge", MERGED)
def _(spark: SparkSession, d: str) -> DataFrame:
    return mg.range_merge(_order_runs(spark, d), 8).select("pos", "key", "arrival")


@query("concat_merge", MERGED.replace(ORDERS, stream_sql("events")))
def _(spark: SparkSession, d: str) -> DataFrame:
    """Streams of a sorted table, cut into splits: value-disjoint runs that are only appended."""
    rows = stream(spark, d, "events").withColumn("sorter_id", F.floor(F.col("arrival") / 1000).cast("int"))
    return mg.concat_merge(generate_runs(rows, RunConfig(100))).select("pos", "key", "arrival")


@query("concat_merge_overlapping", MERGED)
def _(spark: SparkSession, d: str) -> DataFrame:
    return mg.concat_merge(_order_runs(spark, d)).select("pos", "key", "arrival")


@query("merge_distinct_values", f"WITH s AS ({stream_sql('values')}), u AS (SELECT key, min(arrival) AS arrival FROM s GROUP BY key) SELECT row_number() OVER (ORDER BY key) - 1 AS pos, key, arrival FROM u")
def _(spark: SparkSession, d: str) -> DataFrame:
    runs = generate_runs(stream(spark, d, "values"), RunConfig(200))
    return mg.merge_tree(runs, 10, distinct=True)[0].select("pos", "key", "arrival")


@query("exact_sort_orders", MERGED.replace("row_number() OVER (ORDER BY key, arrival) - 1 AS pos, ", ""))
def _(spark: SparkSession, d: str) -> DataFrame:
    return exact_sort(stream(spark, d, "orders"), "key", "arrival").select("key", "arrival")


@query("adaptive_sort_orders", MERGED)
def _(spark: SparkSession, d: str) -> DataFrame:
    return adaptive_sort(stream(spark, d, "orders"), 100)[0].select("pos", "key", "arrival")


@query("adaptive_sort_events", MERGED.replace(ORDERS, stream_sql("events")))
def _(spark: SparkSession, d: str) -> DataFrame:
    return adaptive_sort(stream(spark, d, "events"), 100)[0].select("pos", "key", "arrival")


@query("pointer_sort_orders", "SELECT row_number() OVER (ORDER BY CAST(round(o_totalprice * 100) AS BIGINT), o_orderkey) - 1 AS pos, o_orderkey, o_orderstatus, CAST(round(o_totalprice * 100) AS BIGINT) AS cents FROM orders")
def _(spark: SparkSession, d: str) -> DataFrame:
    rows = table(spark, d, "orders").withColumn("cents", cents("o_totalprice"))
    return pointer_sort(rows, RunConfig(100), "cents", "o_orderkey", ["o_orderkey", "o_orderstatus", "cents"]).select("pos", "o_orderkey", "o_orderstatus", "cents")


GRID = [(r, f) for r in (0, 1, 2, 9, 10, 11, 100, 400, 12800) for f in (2, 4, 10, 64)]
GRID_SQL = """WITH RECURSIVE g(runs, fan_in) AS (SELECT CAST(r AS BIGINT), CAST(f AS BIGINT) FROM (VALUES (0), (1), (2), (9), (10), (11), (100), (400), (12800)) a(r), (VALUES (2), (4), (10), (64)) b(f)),
 t(runs, fan_in, remaining, passes, opens) AS (SELECT runs, fan_in, runs, 0, 0 FROM g UNION ALL
  SELECT runs, fan_in, (remaining + fan_in - 1) // fan_in, passes + 1, opens + remaining FROM t WHERE remaining > 1)
 SELECT runs, fan_in, CAST(max(passes) AS BIGINT) AS passes, CAST(max(opens) AS BIGINT) AS opens, (SELECT count(*) FROM orders) * CAST(max(passes) AS BIGINT) AS moved FROM t GROUP BY ALL"""


@query("merge_passes_table", GRID_SQL)
def _(spark: SparkSession, d: str) -> DataFrame:
    n = stream(spark, d, "orders").count()
    rows = [(r, f, c["passes"], c["opens"], c["moved"]) for r, f in GRID for c in [mg.merge_cost(r, f, n)]]
    return spark.createDataFrame(rows, "runs long, fan_in long, passes long, opens long, moved long")


@query("merge_smallest_first", MERGED)
def _(spark: SparkSession, d: str) -> DataFrame:
    """The shortest-first plan, executed over runs of unequal length."""
    runs = mg.numbered(_order_runs(spark, d))
    lengths = [r["length"] for r in q.run_lengths(runs).orderBy("run_id").collect()]  # the run directory
    return mg.merge_by_plan(runs, mg.plan_smallest_first(lengths, 10)[0]).select("pos", "key", "arrival")


@query("merge_files_read_ahead", f"SELECT key AS pos, key, arrival FROM ({ranked_sql('random')})")
def _(spark: SparkSession, d: str) -> DataFrame:
    """Stored runs merged by pages with fan-in 4, the next two pages read ahead."""
    with scratch(spark, keep=True) as folder:
        rs.write_runs(generate_runs(ranked(spark, d, "random"), named("cfg3", 2000)), f"{folder}/runs")
    return kway.merge_files(spark, f"{folder}/runs", 4, 2)[0].select("pos", "key", "arrival")


@query("fan_in_costs", "WITH RECURSIVE r AS (SELECT CAST(ceil(count(*) / (SELECT ceil(count(*) / 400.0) FROM lineitem)) AS BIGINT) AS runs, count(*) AS n FROM lineitem), t(fan_in, remaining, passes, opens) AS (SELECT CAST(f AS INTEGER), runs, 0, 0 FROM r, (VALUES (2), (4), (8), (10), (16), (32), (64), (400)) v(f) UNION ALL SELECT fan_in, (remaining + fan_in - 1) // fan_in, passes + 1, opens + remaining FROM t WHERE remaining > 1) SELECT fan_in, CAST(max(passes) AS BIGINT) AS passes, (SELECT n FROM r) * CAST(max(passes) AS BIGINT) AS moved, CAST(max(opens) AS BIGINT) AS opens FROM t GROUP BY fan_in")
def _(spark: SparkSession, d: str) -> DataFrame:
    """The fan-in sweep over 400 sorted runs: what each fan-in reads, writes and opens."""
    rows = ranked(spark, d, "random")
    m = -(-rows.count() // 400)
    return q.merge_costs(generate_runs(rows, RunConfig(m), "chunk_sort"), [2, 4, 8, 10, 16, 32, 64, 400])


# --- memory in bytes: whole texts as keys

TEXT_LOADS = """WITH RECURSIVE s AS (SELECT row_number() OVER (ORDER BY doc_id) AS i, doc_id, text, 8 + coalesce(octet_length(encode(text)), 0) AS b FROM documents),
 t(i, run_id, used) AS (SELECT 0::BIGINT, 0::BIGINT, 0::BIGINT UNION ALL
  SELECT s.i, CASE WHEN t.used = 0 OR t.used + s.b <= 200000 THEN t.run_id ELSE t.run_id + 1 END, CASE WHEN t.used + s.b <= 200000 THEN t.used + s.b ELSE s.b END FROM t JOIN s ON s.i = t.i + 1)
 SELECT CAST(run_id AS INTEGER) AS run_id, row_number() OVER (PARTITION BY run_id ORDER BY encode(text) NULLS FIRST, doc_id) - 1 AS seg_pos, doc_id FROM s JOIN t USING (i)"""


def _texts(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "documents").select(F.col("doc_id").alias("arrival"), F.col("text").alias("key"))


@query("chunk_bytes_documents", TEXT_LOADS)
def _(spark: SparkSession, d: str) -> DataFrame:
    """Memory loads of 200,000 bytes."""
    runs = generate_runs(_texts(spark, d), RunConfig(200_000, memory_unit="bytes"), "chunk_sort")
    return runs.select("run_id", "seg_pos", F.col("arrival").alias("doc_id"))


def _sorted_by_bytes(method: str) -> None:
    @query(f"{method}_bytes_documents", "SELECT row_number() OVER (ORDER BY encode(text) NULLS FIRST, doc_id) - 1 AS pos, doc_id FROM documents")
    def _(spark: SparkSession, d: str) -> DataFrame:
        """Texts sorted by runs whose memory is 200,000 bytes, however long they are."""
        runs = generate_runs(_texts(spark, d), RunConfig(200_000, memory_unit="bytes"), method)
        return mg.range_merge(runs).select("pos", F.col("arrival").alias("doc_id"))


for _m in ("single_heap", "dual_heap"):
    _sorted_by_bytes(_m)


# --- run storage


@query("run_directory_chunk", f"WITH s AS ({ORDERS}) SELECT CAST(arrival // 100 AS INTEGER) AS run_id, 'up' AS segment, CAST(ceil(count(*) / 28.0) AS BIGINT) AS n_files, CAST(8 AS BIGINT) AS n_pages, CAST(2 AS BIGINT) AS offset_page, CAST(1 AS BIGINT) AS offset_pos, count(*) AS n_records, min(key) AS min_key, max(key) AS max_key FROM s GROUP BY 1")
def _(spark: SparkSession, d: str) -> DataFrame:
    runs = generate_runs(stream(spark, d, "orders"), RunConfig(100), "chunk_sort")
    return rs.run_directory(runs, 4, 8).select("run_id", "segment", "n_files", "n_pages", "offset_page", "offset_pos", "n_records", "min_key", "max_key")


def _falling(spark: SparkSession, d: str) -> DataFrame:
    """Chunk-sorted runs of falling order, as a lower heap would release them."""
    runs = generate_runs(stream(spark, d, "orders").withColumn("key", -F.col("key")), RunConfig(100), "chunk_sort")
    return runs.withColumns({"segment": F.lit("low"), "key": -F.col("key")})


FALLING = f"WITH s AS ({ORDERS}), r AS (SELECT CAST(arrival // 100 AS INTEGER) AS run_id, row_number() OVER (PARTITION BY arrival // 100 ORDER BY -key, arrival) - 1 AS p, count(*) OVER (PARTITION BY arrival // 100) AS n, key FROM s)"


@query("backward_pages", FALLING + " SELECT run_id, p // 28 AS file, 8 - (p % 28) // 4 AS page, 4 - p % 4 AS page_pos, n - 1 - p AS read_pos, key FROM r")
def _(spark: SparkSession, d: str) -> DataFrame:
    return rs.backward_pages(_falling(spark, d), 4, 8).select("run_id", "file", "page", "page_pos", "read_pos", "key")


@query("backward_headers", FALLING + ", g AS (SELECT run_id, max(n) AS n FROM r GROUP BY 1), u AS (SELECT *, CAST(ceil(n / 28.0) AS BIGINT) AS n_files FROM g) SELECT run_id, n_files, 2 + (n_files * 28 - n) // 4 AS offset_page, 1 + (n_files * 28 - n) % 4 AS offset_pos, n_files * 28 - n AS unused_slots FROM u")
def _(spark: SparkSession, d: str) -> DataFrame:
    directory = rs.run_directory(_falling(spark, d), 4, 8)
    waste = rs.storage_waste(directory.withColumn("sorter_id", F.col("run_id")), 4, 8).withColumnRenamed("sorter_id", "run_id")
    return directory.join(waste, "run_id").select("run_id", "n_files", "offset_page", "offset_pos", "unused_slots")


@query("backward_files_headers", FALLING + ", g AS (SELECT DISTINCT run_id, n, p // 28 AS file FROM r), u AS (SELECT *, CAST(ceil(n / 28.0) AS BIGINT) AS n_files, least(28, n - 28 * file) AS n_records FROM g) SELECT run_id, file, n_records, n_files, 8::BIGINT AS n_pages, 2 + (28 - n_records) // 4 AS offset_page, 1 + (28 - n_records) % 4 AS offset_pos, 512::BIGINT AS n_bytes FROM u")
def _(spark: SparkSession, d: str) -> DataFrame:
    """What the headers of written files say, 8 pages of 4 records each."""
    files = rs.backward_files(_falling(spark, d), 4, 8)
    number = lambda i: F.conv(F.hex(F.reverse(F.substring("content", 8 * i + 1, 8))), 16, 10).cast("long")
    heads = [number(i).alias(c) for i, c in enumerate(("n_files", "n_pages", "offset_page", "offset_pos"))]
    return files.select("run_id", "file", "n_records", *heads, F.length("content").cast("long").alias("n_bytes"))


@query("backward_files_read", FALLING.replace("n, key FROM", "n, key, arrival FROM") + " SELECT run_id, p // 28 AS file, n - 1 - p AS read_pos, key, arrival FROM r")
def _(spark: SparkSession, d: str) -> DataFrame:
    """Falling segments written to backward files, the files stored, and read rising."""
    with scratch(spark, keep=True) as folder:
        rs.backward_files(_falling(spark, d), 4, 8).write.parquet(f"{folder}/files")
    return rs.read_backward_files(spark.read.parquet(f"{folder}/files"), 4).select("run_id", "file", "read_pos", "key", "arrival")


@query("run_store_round_trip", f"WITH s AS ({ORDERS}) SELECT count(*) AS n, CAST(sum(key) AS BIGINT) AS keys, true AS in_order FROM s")
def _(spark: SparkSession, d: str) -> DataFrame:
    """Runs written by segment and read back, all of them, in file order of each run."""
    with scratch(spark, keep=True) as folder:
        rs.write_runs(_order_runs(spark, d), f"{folder}/runs")
        rows = spark.read.parquet(f"{folder}/runs")
    w = Window.partitionBy("sorter_id", "run_id").orderBy("seg_rank", "out_pos")
    return rows.withColumn("before", F.lag("key").over(w)).agg(F.count(F.lit(1)).alias("n"), F.sum("key").alias("keys"), (F.count_if(F.col("before") > F.col("key")) == 0).alias("in_order"))


# --- shapes, profiles, theory


def _shape(shape: str) -> None:
    @query(f"shape_{shape}", ranked_sql(shape))
    def _(spark: SparkSession, d: str) -> DataFrame:
        return ranked(spark, d, shape)


for _s in SHAPES:
    _shape(_s)

NOISE = f"SELECT r, CAST(1 + floor(r * 999999999 / n) + (CAST('0x' || substr(md5(concat_ws('|', {', '.join(IDS)})), 1, 8) AS BIGINT) % 1000) + 1 AS BIGINT) AS key FROM (SELECT *, row_number() OVER (ORDER BY CAST(round(l_extendedprice * 100) AS BIGINT), {', '.join(IDS)}) - 1 AS r, count(*) OVER () AS n FROM lineitem)"


@query("shape_noisy", NOISE)
def _(spark: SparkSession, d: str) -> DataFrame:
    rows = table(spark, d, "lineitem").select(*IDS, cents("l_extendedprice").alias("price"))
    rows = rows.withColumn("r", (F.row_number().over(Window.orderBy("price", *IDS)) - 1).cast("long")).withColumn("n", F.count(F.lit(1)).over(Window.partitionBy()))
    return rows.select("r", noisy(F.col("r"), F.col("n"), digest(*IDS)).alias("key"))


def _profile(name: str) -> None:
    s = stream_sql(name)

    @query(f"order_profile_{name}", f"WITH s AS ({s}), t AS (SELECT *, key - lag(key) OVER (ORDER BY arrival) AS step FROM s) SELECT count(*) AS n, count(*) FILTER (step < 0) + 1 AS natural_runs, count(*) FILTER (step > 0) AS ups, count(*) FILTER (step < 0) AS downs, count(*) FILTER (step = 0) AS ties, round(corr(key, arrival), 6) AS correlation FROM t")
    def _(spark: SparkSession, d: str) -> DataFrame:
        return q.order_profile(stream(spark, d, name).withColumn("sorter_id", F.lit(0))).drop("sorter_id")


for _n in ("orders", "events", "values", "part"):
    _profile(_n)


@query("run_length_distribution", f"WITH s AS ({ORDERS}), r AS (SELECT arrival // 100 AS run_id, count(*) AS length FROM s GROUP BY 1) SELECT count(*) AS runs, min(length) AS least, avg(length) AS average, max(length) AS most FROM r")
def _(spark: SparkSession, d: str) -> DataFrame:
    runs = generate_runs(stream(spark, d, "orders"), RunConfig(100), "chunk_sort")
    return q.length_distribution(runs).select("runs", "least", "average", "most")


@query("relative_run_length", f"WITH s AS ({ORDERS}), r AS (SELECT count(DISTINCT arrival // 100) AS n_runs, count(*) AS n_records FROM s) SELECT n_runs, n_records, CASE WHEN n_runs > 1 THEN round(n_records / (n_runs * 100), 6) END AS avg_run_len_rel, n_runs = 1 AS unbounded FROM r")
def _(spark: SparkSession, d: str) -> DataFrame:
    runs = generate_runs(stream(spark, d, "orders"), RunConfig(100), "chunk_sort")
    return q.avg_run_len_rel(runs, 100).drop("sorter_id")


@query("segment_profile_mixed", "SELECT count(*) AS n, true AS four_segments FROM lineitem")
def _(spark: SparkSession, d: str) -> DataFrame:
    p = q.segment_profile(generate_runs(ranked(spark, d, "mixed"), named("cfg2", 240)))
    total = sum((F.col(c) for c in ("low", "in_low", "in_up", "up")), F.lit(0))
    return p.select(total.alias("n"), (F.least("low", "in_low", "in_up", "up") > 0).alias("four_segments"))


@query("scale_generator", "SELECT CAST(sorter AS INTEGER) AS sorter_id, CAST(250 AS BIGINT) AS n, CAST(250 * 249 / 2 AS BIGINT) AS keys FROM range(8) t(sorter)")
def _(spark: SparkSession, d: str) -> DataFrame:
    """Streams of a shape made by closed forms: each stream is a permutation of its ranks."""
    return scaled(spark, "mixed", 2000, 8).groupBy("sorter_id").agg(F.count(F.lit(1)).alias("n"), F.sum("key").alias("keys"))


@query("independent_sorters", "SELECT CAST(sorter AS INTEGER) AS sorter_id, CAST(1 AS BIGINT) AS n_runs, CAST(2500 AS BIGINT) AS n_records FROM range(8) t(sorter)")
def _(spark: SparkSession, d: str) -> DataFrame:
    """Streams that are scan partitions already: no exchange, no sort."""
    return q.n_runs(generate_runs(scaled(spark, "reverse", 20_000, 8), RunConfig(100), presplit=True))


@query("flagship_sort", f"WITH s AS ({ranked_sql('mixed')}) SELECT row_number() OVER (ORDER BY key, arrival) - 1 AS pos, key, arrival FROM s")
def flagship(spark: SparkSession, d: str) -> DataFrame:
    """Mixed-shape lineitem through the two-heap method, one stream, merged with fan-in 10."""
    return mg.merge_tree(generate_runs(ranked(spark, d, "mixed"), named("cfg3", 100)), 10)[0].select("pos", "key", "arrival")


@query("shape_concatenated", " UNION ALL ".join(f"SELECT {k} * (SELECT count(*) FROM lineitem) + arrival AS arrival, key FROM ({ranked_sql(s)}) s{k}" for k, s in enumerate(("sorted", "reverse", "alternating"))))
def _(spark: SparkSession, d: str) -> DataFrame:
    """Shapes one after the other in one stream."""
    return concatenated([ranked(spark, d, s) for s in ("sorted", "reverse", "alternating")])


@query("runs_valid_concatenated", "SELECT 3 * count(*) AS n, CAST(0 AS BIGINT) AS unsorted, CAST(0 AS BIGINT) AS overlaps, CAST(0 AS BIGINT) AS missing, CAST(0 AS BIGINT) AS extra FROM lineitem")
def _(spark: SparkSession, d: str) -> DataFrame:
    rows = stored(concatenated([ranked(spark, d, s) for s in ("sorted", "reverse", "alternating")]))
    return q.validate(generate_runs(rows, named("cfg3", 240)), rows)


EVENTS_NULL = "SELECT event_id AS arrival, CASE WHEN event_id % 7 > 0 THEN CAST(round(value * 100) AS BIGINT) END AS key FROM events"


def _null_keys(name: str, ascending: bool, nulls: str) -> None:
    order = f"key {'ASC' if ascending else 'DESC'} NULLS {nulls.upper()}, arrival"

    @query(f"runs_null_keys_{name}", f"WITH s AS ({EVENTS_NULL}) SELECT row_number() OVER (ORDER BY {order}) - 1 AS pos, key, arrival FROM s")
    def _(spark: SparkSession, d: str) -> DataFrame:
        """Null keys first or last under a rising or falling order."""
        rows = stream(spark, d, "values").withColumn("key", F.when(F.col("arrival") % 7 > 0, F.col("key")))
        runs = generate_runs(rows, RunConfig(100, buffer_share=0.1, ascending=ascending, nulls=nulls))
        turned = runs.withColumn("key", F.col("key") if ascending else -F.col("key"))
        out = mg.range_merge(turned, nulls=nulls)
        return out.select("pos", (F.col("key") if ascending else -F.col("key")).alias("key"), "arrival")


for _n, _a, _w in (("first", True, "first"), ("last", True, "last"), ("falling_last", False, "last")):
    _null_keys(_n, _a, _w)


@query("runs_falling_texts", "SELECT row_number() OVER (ORDER BY c_name DESC, c_custkey) - 1 AS pos, c_name FROM customer")
def _(spark: SparkSession, d: str) -> DataFrame:
    """Text keys under a falling order: every run is concatenated from its segments, runs are merged by range."""
    rows = table(spark, d, "customer").select(F.col("c_custkey").alias("arrival"), F.col("c_name").alias("key"))
    runs = generate_runs(rows, RunConfig(100, ascending=False, buffer_share=0.1))
    return mg.range_merge(runs, ascending=False).select("pos", F.col("key").alias("c_name"))
