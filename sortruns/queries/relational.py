"""The relational operators that surround a sorter, each with the SQL that gives the same rows."""

from __future__ import annotations

from collections.abc import Iterator
from heapq import heapify, heappop, heapreplace
from uuid import uuid4

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..config import RunConfig
from ..functions.keys import cents, encode
from ..functions.theory import widest_gap
from ..operators.generate import generate_runs
from ..operators.measures import n_runs
from ..operators.merge import merge_join, plan_merge, with_pos
from ..sources.folders import scratch
from ..sources.shapes import ShapeSource
from .base import query, stream, stream_sql, table

CENTS = "CAST(round({} * 100) AS BIGINT)"
PRICE = CENTS.format("o_totalprice")


def op(name: str, sql: str | None, *tables: str):
    """Register a query over tables that are handed in as DataFrames."""

    def put(f):
        @query(name, sql)
        def _(spark: SparkSession, d: str) -> DataFrame:
            return f(*(table(spark, d, t) for t in tables))

        return f

    return put


def count(name: str = "n"):
    return F.count(F.lit(1)).alias(name)


# --- sources and sinks

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


@query("R_scan_counts", " UNION ALL ".join(f"SELECT '{t}' AS name, count(*) AS n FROM {t}" for t in TABLES))
def _(spark, d):
    out = None
    for t in TABLES:
        one = table(spark, d, t).agg(count()).select(F.lit(t).alias("name"), "n")
        out = one if out is None else out.unionByName(one)
    return out


@op("R_pruned_scan", f"SELECT o_orderkey, {PRICE} AS cents FROM orders WHERE o_totalprice > 200000 AND o_orderstatus = 'F'", "orders")
def _(o):
    return o.where("o_totalprice > 200000 AND o_orderstatus = 'F'").select("o_orderkey", cents("o_totalprice").alias("cents"))


@op("R_file_position", "SELECT o_orderkey AS position, o_orderkey FROM orders", "orders")
def _(o):
    return o.select(F.col("_metadata.row_index").alias("position"), "o_orderkey")


def _round_trip(kind: str) -> None:
    """Written and read again in a format."""

    @query(f"R_round_trip_{kind}", "SELECT n_nationkey, n_name, n_regionkey FROM nation")
    def _(spark, d):
        n = table(spark, d, "nation").select(F.col("n_nationkey").cast("long"), "n_name", F.col("n_regionkey").cast("long"))
        with scratch(spark, keep=True) as folder:
            if kind == "text":
                n.select(F.concat_ws("|", *n.columns).alias("value")).write.text(f"{folder}/t")
                part = F.split("value", r"\|")
                return spark.read.text(f"{folder}/t").select(part[0].cast("long").alias("n_nationkey"), part[1].alias("n_name"), part[2].cast("long").alias("n_regionkey"))
            n.write.format(kind).save(f"{folder}/t", **({"header": True} if kind == "csv" else {}))
            return spark.read.schema(n.schema).option("header", True).format(kind).load(f"{folder}/t")


for _kind in ("csv", "json", "orc", "parquet", "text"):
    _round_trip(_kind)


@query("R_data_source", f"WITH r AS (SELECT key, row_number() OVER (ORDER BY key, arrival) - 1 AS rank, (count(*) OVER () + 3) // 4 AS size FROM ({stream_sql('orders')})) SELECT CAST(rank // size AS INTEGER) AS sorter_id, count(*) AS n, CAST(sum(key) AS BIGINT) AS keys FROM r GROUP BY 1")
def _(spark, d):
    """The prices of orders in a shape: the data source deals their ranks over four streams."""
    orders = with_pos(stream(spark, d, "orders")).select("pos", F.col("key").alias("price"))
    n = table(spark, d, "orders").count()
    spark.dataSource.register(ShapeSource)
    rows = spark.read.format("sort_shape").option("shape", "mixed").option("records", n).option("streams", 4).load()
    rank = F.col("sorter_id") * F.lit(-(-n // 4)) + F.col("key")
    return rows.withColumn("pos", rank).join(orders, "pos").groupBy("sorter_id").agg(count(), F.sum("price").alias("keys"))


@op("R_bucketed_table", "SELECT o_custkey, count(*) AS n FROM orders GROUP BY 1", "orders")
def _(o):
    spark, name = o.sparkSession, f"bucketed_{uuid4().hex}"
    try:
        o.select("o_custkey", "o_orderkey").write.bucketBy(8, "o_custkey").sortBy("o_custkey").saveAsTable(name)
        out = spark.table(name).groupBy("o_custkey").agg(count())  # no exchange: buckets are co-located
        return spark.createDataFrame(out.collect(), out.schema)
    finally:
        spark.sql(f"DROP TABLE IF EXISTS {name}")


@op("R_partitioned_sink", "SELECT o_orderstatus, count(*) AS n, CAST(sum(o_orderkey) AS BIGINT) AS keys FROM orders GROUP BY 1", "orders")
def _(o):
    with scratch(o.sparkSession, keep=True) as folder:
        o.select("o_orderstatus", "o_orderkey").repartition("o_orderstatus").sortWithinPartitions("o_orderkey").write.partitionBy("o_orderstatus").parquet(f"{folder}/t")
        return o.sparkSession.read.parquet(f"{folder}/t").groupBy("o_orderstatus").agg(count(), F.sum("o_orderkey").alias("keys"))


# --- filters and projections


@op("F_predicates", "SELECT p_partkey FROM part WHERE p_size BETWEEN 5 AND 25 AND p_brand IN ('Brand#11', 'Brand#12', 'Brand#23') AND p_name LIKE '%a%' AND p_type IS NOT NULL", "part")
def _(p):
    return p.where(F.col("p_size").between(5, 25) & F.col("p_brand").isin("Brand#11", "Brand#12", "Brand#23") & F.col("p_name").like("%a%") & F.col("p_type").isNotNull()).select("p_partkey")


@op("F_top_n_threshold", f"SELECT o_orderkey, {PRICE} AS cents FROM orders ORDER BY cents DESC, o_orderkey LIMIT 50", "orders")
def _(o):
    """Runs whose greatest key is under the n-th best of the others' greatest keys are never read on."""
    rows = o.select("o_orderkey", cents("o_totalprice").alias("cents")).withColumn("run", F.floor(F.col("o_orderkey") / 500))
    best = rows.withColumn("nth", F.row_number().over(Window.partitionBy("run").orderBy(F.desc("cents"), "o_orderkey"))).where("nth <= 50")
    floor = best.orderBy(F.desc("cents"), "o_orderkey").limit(50).agg(F.min("cents").alias("floor"))
    return rows.join(F.broadcast(floor), F.col("cents") >= F.col("floor")).orderBy(F.desc("cents"), "o_orderkey").limit(50).select("o_orderkey", "cents")


@op("F_run_range_pruning", f"SELECT o_orderkey, {PRICE} AS cents FROM orders WHERE {PRICE} BETWEEN 10000000 AND 10500000", "orders")
def _(o):
    """A key range opens only runs whose directory entry overlaps it."""
    rows = o.select("o_orderkey", cents("o_totalprice").alias("cents")).withColumn("run", F.floor(F.col("o_orderkey") / 100))
    hit = rows.groupBy("run").agg(F.min("cents").alias("lo"), F.max("cents").alias("hi")).where("lo <= 10500000 AND hi >= 10000000")
    return rows.join(hit, "run", "left_semi").where("cents BETWEEN 10000000 AND 10500000").select("o_orderkey", "cents")


@op("F_computed_keys", "SELECT event_id, epoch_us((SELECT max(ts) FROM events)) - epoch_us(ts) AS age, CAST(round(value * 100) AS BIGINT) AS cents FROM events", "events")
def _(e):
    t = F.unix_micros(F.col("ts").cast("timestamp"))
    newest = e.agg(F.max(t).alias("newest"))
    return e.crossJoin(F.broadcast(newest)).select("event_id", (F.col("newest") - t).alias("age"), cents("value").alias("cents"))


# --- joins


@op("J_sort_merge", f"SELECT o_orderkey, count(*) AS n, CAST(sum({CENTS.format('l_extendedprice')}) AS BIGINT) AS cents FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1", "orders", "lineitem")
def _(o, li):
    return o.hint("merge").join(li, o.o_orderkey == li.l_orderkey).groupBy("o_orderkey").agg(count(), F.sum(cents("l_extendedprice")).alias("cents"))


@op("J_merge_join_on_runs", f"SELECT o_orderkey, {CENTS.format('l_extendedprice')} AS cents FROM orders JOIN lineitem ON o_orderkey = l_orderkey", "orders", "lineitem")
def _(o, li):
    """Both sides' runs are merged into each other; neither side is sorted."""
    left = generate_runs(o.select(F.col("o_custkey").alias("arrival"), F.col("o_orderkey").cast("long").alias("key")), RunConfig(500, "none", release_batch=16))
    lines = li.select(F.col("l_orderkey").cast("long").alias("key"), F.col("l_linenumber").cast("long").alias("arrival"), cents("l_extendedprice").alias("cents"))
    right = generate_runs(lines, RunConfig(2000, "none", release_batch=64), payload=["cents"])
    return merge_join(left, right).withColumnRenamed("key", "o_orderkey")


@op("J_broadcast", "SELECT r_name, n_name FROM nation JOIN region ON n_regionkey = r_regionkey", "nation", "region")
def _(n, r):
    return n.join(F.broadcast(r), n.n_regionkey == r.r_regionkey).select("r_name", "n_name")


@op("J_shuffle_hash", "SELECT c_mktsegment, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1", "orders", "customer")
def _(o, c):
    return o.join(c.hint("shuffle_hash"), o.o_custkey == c.c_custkey).groupBy("c_mktsegment").agg(count())


def _outer(how: str) -> None:
    @op(f"J_{how}_outer", f"SELECT c_custkey, o_orderkey FROM customer {how} JOIN orders ON o_custkey = c_custkey", "customer", "orders")
    def _(c, o):
        return c.join(o, F.col("o_custkey") == F.col("c_custkey"), how).select("c_custkey", "o_orderkey")


for _how in ("left", "right", "full"):
    _outer(_how)


@op("J_semi", "SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders)", "customer", "orders")
def _(c, o):
    return c.join(o, c.c_custkey == o.o_custkey, "left_semi").select("c_custkey")


@op("J_anti", "SELECT c_custkey FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders WHERE o_custkey IS NOT NULL)", "customer", "orders")
def _(c, o):
    return c.join(o, c.c_custkey == o.o_custkey, "left_anti").select("c_custkey")


@op("J_nested_loop", "SELECT a.r_name AS a, b.r_name AS b FROM region a JOIN region b ON a.r_name < b.r_name", "region", "region")
def _(a, b):
    """A condition without equality, over the five regions."""
    return a.alias("a").join(F.broadcast(b).alias("b"), F.col("a.r_name") < F.col("b.r_name")).select(F.col("a.r_name").alias("a"), F.col("b.r_name").alias("b"))


DIRECTORY = f"SELECT o_orderkey // 500 AS run, min({PRICE}) AS lo, min({PRICE}) + 200000 AS hi FROM orders GROUP BY 1"


@op("J_range_overlap", f"WITH d AS ({DIRECTORY}) SELECT a.run AS a, b.run AS b FROM d a JOIN d b ON a.run < b.run AND a.lo <= b.hi AND b.lo <= a.hi", "orders")
def _(o):
    """Overlapping key ranges: each is put into the bins it touches, and the first common bin decides."""
    width = 100_000
    runs = o.groupBy(F.floor(F.col("o_orderkey") / 500).alias("run")).agg(F.min(cents("o_totalprice")).alias("lo")).withColumn("hi", F.col("lo") + 200_000)
    binned = runs.withColumn("bin", F.explode(F.sequence(F.floor(F.col("lo") / width), F.floor(F.col("hi") / width))))
    a, b = binned.alias("a"), binned.alias("b")
    first = F.greatest(F.floor(F.col("a.lo") / width), F.floor(F.col("b.lo") / width)) == F.col("a.bin")
    return a.join(b, (F.col("a.bin") == F.col("b.bin")) & (F.col("a.run") < F.col("b.run")) & (F.col("a.lo") <= F.col("b.hi")) & (F.col("b.lo") <= F.col("a.hi")) & first).select(F.col("a.run").alias("a"), F.col("b.run").alias("b"))


@op("J_as_of", "WITH p AS (SELECT * FROM events WHERE event_type = 'purchase'), c AS (SELECT * FROM events WHERE event_type = 'click') SELECT p.event_id, c.event_id AS click FROM p ASOF LEFT JOIN c ON p.user_id = c.user_id AND p.ts >= c.ts", "events")
def _(e):
    """The last click of the user at or before each purchase: one sort by user and time, no join."""
    both = e.where("event_type IN ('purchase', 'click')").withColumn("click", F.when(F.col("event_type") == "click", F.col("event_id")))
    w = Window.partitionBy("user_id").orderBy("ts", F.when(F.col("event_type") == "click", 0).otherwise(1)).rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn("click", F.last("click", ignorenulls=True).over(w)).where("event_type = 'purchase'").select("event_id", "click")


@op("J_band", "SELECT a.o_orderkey AS a, b.o_orderkey AS b FROM orders a JOIN orders b ON a.o_custkey = b.o_custkey AND a.o_orderkey < b.o_orderkey AND abs(date_diff('day', a.o_orderdate, b.o_orderdate)) <= 3", "orders")
def _(o):
    """Orders of a customer at most three days apart, by bins of four days and their neighbours."""
    day = F.datediff(F.col("o_orderdate"), F.lit("1970-01-01"))
    rows = o.select("o_orderkey", "o_custkey", day.alias("day")).withColumn("bin", F.floor(F.col("day") / 4))
    a, b = rows.alias("a"), rows.withColumn("bin", F.explode(F.array(F.col("bin") - 1, F.col("bin"), F.col("bin") + 1))).alias("b")
    return a.join(b, (F.col("a.o_custkey") == F.col("b.o_custkey")) & (F.col("a.bin") == F.col("b.bin")) & (F.col("a.o_orderkey") < F.col("b.o_orderkey")) & (F.abs(F.col("a.day") - F.col("b.day")) <= 3)).select(F.col("a.o_orderkey").alias("a"), F.col("b.o_orderkey").alias("b"))


@op("J_lateral", f"SELECT * FROM (SELECT o_orderkey, l_linenumber, {CENTS.format('l_extendedprice')} AS cents, CAST(row_number() OVER (PARTITION BY o_orderkey ORDER BY {CENTS.format('l_extendedprice')} DESC, l_linenumber, l_partkey, l_suppkey) AS INTEGER) AS nth FROM orders JOIN lineitem ON o_orderkey = l_orderkey) WHERE nth <= 2", "orders", "lineitem")
def _(o, li):
    """The two dearest lines of each order; the lateral top-k becomes a ranked join."""
    w = Window.partitionBy("o_orderkey").orderBy(F.desc("cents"), "l_linenumber", "l_partkey", "l_suppkey")
    rows = o.select("o_orderkey").join(li, F.col("o_orderkey") == F.col("l_orderkey")).withColumn("cents", cents("l_extendedprice"))
    return rows.withColumn("nth", F.row_number().over(w)).where("nth <= 2").select("o_orderkey", "l_linenumber", "cents", "nth")


# --- aggregates


@op("A_hash_aggregate", f"SELECT l_returnflag, l_linestatus, count(*) AS n, CAST(sum({CENTS.format('l_extendedprice')}) AS BIGINT) AS cents FROM lineitem GROUP BY ALL", "lineitem")
def _(li):
    return li.groupBy("l_returnflag", "l_linestatus").agg(count(), F.sum(cents("l_extendedprice")).alias("cents"))


@op("A_sorted_aggregate", f"SELECT o_custkey, count(*) AS n, CAST(sum({PRICE}) AS BIGINT) AS cents FROM orders GROUP BY 1", "orders")
def _(o):
    """Groups leave as soon as the sorted input passes them; a task holds one group at a time."""

    def groups(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        open_: tuple[int, int, int] | None = None
        for b in batches:
            k, c = b["o_custkey"].to_numpy(), b["cents"].to_numpy()
            new = np.flatnonzero(np.r_[True, k[1:] != k[:-1]])
            sums, sizes, keys = np.add.reduceat(c, new), np.diff(np.append(new, len(k))), k[new]
            if open_ and open_[0] == keys[0]:
                sizes[0] += open_[1]
                sums[0] += open_[2]
            elif open_:
                keys, sizes, sums = np.r_[open_[0], keys], np.r_[open_[1], sizes], np.r_[open_[2], sums]
            open_ = (int(keys[-1]), int(sizes[-1]), int(sums[-1]))
            yield pa.RecordBatch.from_arrays([pa.array(x[:-1], pa.int64()) for x in (keys, sizes, sums)], ["o_custkey", "n", "cents"])
        if open_:
            yield pa.RecordBatch.from_arrays([pa.array([x], pa.int64()) for x in open_], ["o_custkey", "n", "cents"])

    n = int(o.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    rows = o.select(F.col("o_custkey").cast("long").alias("o_custkey"), cents("o_totalprice").alias("cents"))
    return rows.repartition(n, "o_custkey").sortWithinPartitions("o_custkey").mapInArrow(groups, "o_custkey long, n long, cents long")


@op("A_count_distinct", "SELECT event_type, count(DISTINCT user_id) AS users, true AS close FROM events GROUP BY 1", "events")
def _(e):
    """Exact, and whether the sketch is within 15 percent."""
    exact = e.groupBy("event_type").agg(F.countDistinct("user_id").alias("users"), F.approx_count_distinct("user_id", 0.02).alias("about"))
    return exact.select("event_type", "users", (F.abs(F.col("about") - F.col("users")) <= 0.15 * F.col("users")).alias("close"))


@op("A_distinct_texts", "SELECT md5(text) AS digest, count(*) AS n FROM documents GROUP BY 1", "documents")
def _(x):
    return x.groupBy(F.md5(F.col("text").cast("binary")).alias("digest")).agg(count())


def _margins(kind: str) -> None:
    @op(f"A_{kind}", f"SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY {'GROUPING SETS ((l_returnflag), (l_linestatus), ())' if kind == 'grouping_sets' else kind + '(l_returnflag, l_linestatus)'}", "lineitem")
    def _(li):
        if kind == "grouping_sets":
            return li.groupingSets([["l_returnflag"], ["l_linestatus"], []], "l_returnflag", "l_linestatus").agg(count())
        return getattr(li, kind)("l_returnflag", "l_linestatus").agg(count())


for _kind in ("rollup", "cube", "grouping_sets"):
    _margins(_kind)


@op("A_percentiles", f"SELECT o_orderstatus, round(quantile_cont({PRICE}, 0.5), 3) AS median, round(quantile_cont({PRICE}, 0.9), 3) AS p90, true AS close FROM orders GROUP BY 1", "orders")
def _(o):
    c = cents("o_totalprice")
    d = o.groupBy("o_orderstatus").agg(F.percentile(c, 0.5).alias("median"), F.percentile(c, 0.9).alias("p90"), F.percentile_approx(c, 0.5, 10_000).alias("about"))
    return d.select("o_orderstatus", F.round("median", 3).alias("median"), F.round("p90", 3).alias("p90"), (F.abs(F.col("about") - F.col("median")) <= 0.02 * F.col("median")).alias("close"))


@op("A_min_by_max_by", f"SELECT o_custkey, arg_min(o_orderkey, {PRICE} * 100000000 + o_orderkey) AS cheapest, arg_max(o_orderkey, {PRICE} * 100000000 + o_orderkey) AS dearest FROM orders GROUP BY 1", "orders")
def _(o):
    by = cents("o_totalprice") * 100_000_000 + F.col("o_orderkey")
    return o.groupBy("o_custkey").agg(F.min_by("o_orderkey", by).alias("cheapest"), F.max_by("o_orderkey", by).alias("dearest"))


@op("A_ordered_list", "SELECT conv_id, string_agg(role, ',' ORDER BY turn) AS roles FROM conversations GROUP BY 1", "conversations")
def _(c):
    turns = F.transform(F.array_sort(F.collect_list(F.struct("turn", "role"))), lambda t: t["role"])
    return c.groupBy("conv_id").agg(F.array_join(turns, ",").alias("roles"))


@op("A_pivot", "SELECT o_orderstatus, count(*) FILTER (o_orderpriority = '1-URGENT') AS urgent, count(*) FILTER (o_orderpriority = '2-HIGH') AS high FROM orders GROUP BY 1", "orders")
def _(o):
    p = o.groupBy("o_orderstatus").pivot("o_orderpriority", ["1-URGENT", "2-HIGH"]).count().fillna(0)
    return p.select("o_orderstatus", F.col("1-URGENT").alias("urgent"), F.col("2-HIGH").alias("high"))


@op("A_regression", "SELECT round(regr_slope(l_extendedprice, l_quantity), 4) AS slope, round(regr_r2(l_extendedprice, l_quantity), 6) AS r2, round(corr(l_extendedprice, l_quantity), 6) AS r, round(var_samp(l_quantity), 6) AS variance FROM lineitem", "lineitem")
def _(li):
    y, x = F.col("l_extendedprice").cast("double"), F.col("l_quantity").cast("double")
    return li.agg(F.round(F.regr_slope(y, x), 4).alias("slope"), F.round(F.regr_r2(y, x), 6).alias("r2"), F.round(F.corr(y, x), 6).alias("r"), F.round(F.var_samp(x), 6).alias("variance"))


# --- windows


@op("N_ranks", f"SELECT o_orderkey, CAST(row_number() OVER w AS INTEGER) AS rn, CAST(rank() OVER v AS INTEGER) AS rk, CAST(dense_rank() OVER v AS INTEGER) AS dr, CAST(ntile(4) OVER w AS INTEGER) AS nt, round(percent_rank() OVER v, 6) AS pr, round(cume_dist() OVER v, 6) AS cd FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey), v AS (PARTITION BY o_custkey ORDER BY o_orderdate)", "orders")
def _(o):
    w, v = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey"), Window.partitionBy("o_custkey").orderBy("o_orderdate")
    return o.select("o_orderkey", F.row_number().over(w).alias("rn"), F.rank().over(v).alias("rk"), F.dense_rank().over(v).alias("dr"), F.ntile(4).over(w).alias("nt"), F.round(F.percent_rank().over(v), 6).alias("pr"), F.round(F.cume_dist().over(v), 6).alias("cd"))


@op("N_neighbours", f"SELECT o_orderkey, lag({PRICE}) OVER w AS before, lead({PRICE}) OVER w AS after, first_value({PRICE}) OVER f AS first, last_value({PRICE}) OVER f AS last, nth_value({PRICE}, 2) OVER f AS second FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderkey), f AS (PARTITION BY o_custkey ORDER BY o_orderkey ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)", "orders")
def _(o):
    o = o.withColumn("c", cents("o_totalprice"))
    w = Window.partitionBy("o_custkey").orderBy("o_orderkey")
    f = w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return o.select("o_orderkey", F.lag("c").over(w).alias("before"), F.lead("c").over(w).alias("after"), F.first("c").over(f).alias("first"), F.last("c").over(f).alias("last"), F.nth_value("c", 2).over(f).alias("second"))


@op("N_look_ahead_mean", "SELECT event_id, round(avg(CAST(round(value * 100) AS BIGINT)) OVER (PARTITION BY user_id ORDER BY event_id ROWS BETWEEN CURRENT ROW AND 3 FOLLOWING), 4) AS ahead, CAST(sum(CAST(round(value * 100) AS BIGINT)) OVER (PARTITION BY user_id ORDER BY event_id ROWS UNBOUNDED PRECEDING) AS BIGINT) AS so_far FROM events", "events")
def _(e):
    """The look-ahead sample's mean of each record, and a running sum."""
    w = Window.partitionBy("user_id").orderBy("event_id")
    return e.select("event_id", F.round(F.avg(cents("value")).over(w.rowsBetween(0, 3)), 4).alias("ahead"), F.sum(cents("value")).over(w.rowsBetween(Window.unboundedPreceding, 0)).alias("so_far"))


@op("N_range_frame", "SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY date_diff('day', DATE '1970-01-01', CAST(o_orderdate AS DATE)) RANGE BETWEEN 90 PRECEDING AND CURRENT ROW) AS recent FROM orders", "orders")
def _(o):
    day = F.datediff(F.col("o_orderdate"), F.lit("1970-01-01"))
    return o.select("o_orderkey", F.count(F.lit(1)).over(Window.partitionBy("o_custkey").orderBy(day).rangeBetween(-90, 0)).alias("recent"))


@op("N_islands", "WITH f AS (SELECT user_id, event_id, CASE WHEN lag(value) OVER w > value THEN 1 ELSE 0 END AS fall FROM events WINDOW w AS (PARTITION BY user_id ORDER BY event_id)), g AS (SELECT *, sum(fall) OVER (PARTITION BY user_id ORDER BY event_id) AS island FROM f) SELECT user_id, CAST(island AS BIGINT) AS island, count(*) AS n FROM g GROUP BY ALL", "events")
def _(e):
    w = Window.partitionBy("user_id").orderBy("event_id")
    f = e.withColumn("fall", F.when(F.lag("value").over(w) > F.col("value"), 1).otherwise(0))
    return f.withColumn("island", F.sum("fall").over(w)).groupBy("user_id", "island").agg(count())


@op("N_sessions", "WITH g AS (SELECT *, CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) OVER w > 3600000000 THEN 1 ELSE 0 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)), s AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS session FROM g) SELECT user_id, CAST(session AS BIGINT) AS session, count(*) AS n FROM s GROUP BY ALL", "events")
def _(e):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    t = F.unix_micros(F.col("ts").cast("timestamp"))
    g = e.withColumn("t", t).withColumn("new", F.when(F.col("t") - F.lag("t").over(w) > 3_600_000_000, 1).otherwise(0))
    return g.withColumn("session", F.sum("new").over(w)).groupBy("user_id", "session").agg(count())


# --- sorts, top-k, limits, sets


@op("L_multi_key", f"SELECT row_number() OVER (ORDER BY o_orderpriority ASC NULLS LAST, o_orderstatus DESC, {PRICE}, o_orderkey) - 1 AS pos, o_orderkey FROM orders", "orders")
def _(o):
    key = F.struct("o_orderpriority", (-F.ascii("o_orderstatus")).alias("s"), cents("o_totalprice").alias("c"))
    return with_pos(o.select(key.alias("key"), F.col("o_orderkey").alias("arrival")), 8).select("pos", F.col("arrival").alias("o_orderkey"))


@op("L_null_order", "SELECT CAST(row_number() OVER (ORDER BY CASE WHEN event_id % 7 > 0 THEN event_id END DESC NULLS LAST, event_id) AS INTEGER) AS pos, event_id FROM events", "events")
def _(e):
    """Nulls last under a falling order, ranked by ranges."""
    event = F.col("event_id").cast("long")
    key = F.struct((event % 7 <= 0).alias("none"), F.when(event % 7 > 0, -event).otherwise(F.lit(0)).alias("falling"))
    return with_pos(e.select(key.alias("key"), event.alias("arrival"), "event_id"), 8).select((F.col("pos") + 1).cast("int").alias("pos"), "event_id")


@op("L_sorted_partitions", "SELECT count(*) AS n, CAST(0 AS BIGINT) AS falls FROM orders", "orders")
def _(o):
    rows = o.select(F.pmod("o_custkey", F.lit(8)).alias("p"), cents("o_totalprice").alias("c")).repartition(8, "p").sortWithinPartitions("p", "c")
    w = Window.partitionBy("part").orderBy("nth")
    rows = rows.select("p", "c", F.spark_partition_id().alias("part"), F.monotonically_increasing_id().alias("nth"))
    return rows.withColumn("before", F.lag("c").over(w)).withColumn("same", F.lag("p").over(w) == F.col("p")).agg(count(), F.count_if(F.col("same") & (F.col("before") > F.col("c"))).alias("falls"))


@op("L_stable_sort", "SELECT row_number() OVER (ORDER BY o_orderdate, o_orderkey) - 1 AS pos, o_orderkey FROM orders", "orders")
def _(o):
    """Equal dates keep their order of arrival."""
    return with_pos(o.select(encode(o, "o_orderdate").alias("key"), F.col("o_orderkey").alias("arrival")), 8).select("pos", F.col("arrival").alias("o_orderkey"))


@op("L_top_k", f"SELECT o_orderkey, {PRICE} AS cents FROM orders ORDER BY cents DESC, o_orderkey LIMIT 100", "orders")
def _(o):
    return o.select("o_orderkey", cents("o_totalprice").alias("cents")).orderBy(F.desc("cents"), "o_orderkey").limit(100)


@op("L_top_k_per_group", f"SELECT o_custkey, o_orderkey FROM orders QUALIFY row_number() OVER (PARTITION BY o_custkey ORDER BY {PRICE} DESC, o_orderkey) <= 3", "orders")
def _(o):
    w = Window.partitionBy("o_custkey").orderBy(cents("o_totalprice").desc(), "o_orderkey")
    return o.withColumn("nth", F.row_number().over(w)).where("nth <= 3").select("o_custkey", "o_orderkey")


@op("L_pagination", "SELECT c_custkey, c_name FROM customer ORDER BY c_name, c_custkey LIMIT 40 OFFSET 200", "customer")
def _(c):
    return c.select("c_custkey", "c_name").orderBy("c_name", "c_custkey").offset(200).limit(40)


@op("U_union_by_name", "SELECT c_custkey AS id, c_name AS name FROM customer UNION ALL SELECT s_suppkey, s_name FROM supplier", "customer", "supplier")
def _(c, s):
    return c.select(F.col("c_custkey").cast("long").alias("id"), F.col("c_name").alias("name")).unionByName(s.select(F.col("s_name").alias("name"), F.col("s_suppkey").cast("long").alias("id")))


@op("U_intersect_all", "SELECT c_nationkey AS k FROM customer INTERSECT ALL SELECT s_nationkey FROM supplier", "customer", "supplier")
def _(c, s):
    return c.select(F.col("c_nationkey").alias("k")).intersectAll(s.select(F.col("s_nationkey").alias("k")))


@op("U_except_all", "SELECT c_nationkey AS k FROM customer EXCEPT ALL SELECT s_nationkey FROM supplier", "customer", "supplier")
def _(c, s):
    return c.select(F.col("c_nationkey").alias("k")).exceptAll(s.select(F.col("s_nationkey").alias("k")))


# --- functions


@op("C_strings", "SELECT page_id, lower(substr(url, 1, 5)) AS head, length(url) AS size, regexp_extract(url, '([a-z]+)://', 1) AS scheme, concat_ws('-', page_id, md5(url)) AS tag FROM pages", "pages")
def _(p):
    return p.select("page_id", F.lower(F.substring("url", 1, 5)).alias("head"), F.length("url").cast("long").alias("size"), F.regexp_extract("url", "([a-z]+)://", 1).alias("scheme"), F.concat_ws("-", F.col("page_id").cast("string"), F.md5(F.col("url").cast("binary"))).alias("tag"))


@op("C_dates", "SELECT o_orderkey, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS month, CAST(extract('dow' FROM o_orderdate) AS INTEGER) + 1 AS weekday, strftime(o_orderdate + INTERVAL 45 DAY, '%Y-%m-%d') AS due, epoch_us(CAST(o_orderdate AS TIMESTAMP)) AS micros FROM orders", "orders")
def _(o):
    t = F.col("o_orderdate")
    return o.select("o_orderkey", F.date_format(F.date_trunc("month", t), "yyyy-MM-dd").alias("month"), F.dayofweek(t).alias("weekday"), F.date_format(F.date_add(t.cast("date"), 45), "yyyy-MM-dd").alias("due"), F.unix_micros(t.cast("timestamp")).alias("micros"))


@op("C_math", f"SELECT o_orderkey, CAST(floor({PRICE} / 100.0) AS BIGINT) AS units, (o_orderkey - 500) % 7 AS modulo, (((o_orderkey - 500) % 7) + 7) % 7 AS positive, CAST(ceil(log2(o_orderkey + 2)) AS BIGINT) AS levels, greatest(o_custkey, o_orderkey) AS larger FROM orders", "orders")
def _(o):
    k = F.col("o_orderkey") - 500
    return o.select("o_orderkey", F.floor(cents("o_totalprice") / 100).alias("units"), (k % 7).alias("modulo"), F.pmod(k, F.lit(7)).alias("positive"), F.ceil(F.log2(F.col("o_orderkey") + 2)).alias("levels"), F.greatest("o_custkey", "o_orderkey").alias("larger"))


@op("C_arrays", "SELECT vec_id, CAST(floor(list_sort(embedding)[1] * 1000) AS BIGINT) AS least, CAST(floor(list_reverse(embedding)[1] * 1000) AS BIGINT) AS last, len(embedding[1:8]) AS eight, CAST(list_sum(list_transform(embedding, lambda x: CAST(floor(CAST(x AS DOUBLE) * 256) AS BIGINT))) AS BIGINT) AS total FROM embeddings", "embeddings")
def _(e):
    whole = F.aggregate(F.transform("embedding", lambda x: F.floor(x.cast("double") * 256)), F.lit(0).cast("long"), lambda a, x: a + x)
    thousand = F.lit(1000).cast("float")  # SQL multiplies in single precision
    return e.select("vec_id", F.floor(F.array_sort("embedding")[0] * thousand).alias("least"), F.floor(F.reverse("embedding")[0] * thousand).alias("last"), F.size(F.slice("embedding", 1, 8)).cast("long").alias("eight"), whole.alias("total"))


@op("C_json_maps", "SELECT event_id, CAST(json_extract(props, '$.k') AS BIGINT) AS k FROM events", "events")
def _(e):
    m = F.from_json("props", "map<string,long>")
    return e.select("event_id", F.coalesce(F.map_from_entries(F.map_entries(m))["k"], F.get_json_object("props", "$.k").cast("long")).alias("k"))


@op("C_structs_conditions", f"SELECT o_orderkey, o_custkey < 700 OR (o_custkey = 700 AND o_orderkey < 5000) AS under, CASE WHEN o_orderstatus = 'F' THEN 'final' WHEN o_orderstatus = 'O' THEN 'open' ELSE 'other' END AS state, coalesce(nullif(o_orderkey % 5, 0), -1) AS rest FROM orders", "orders")
def _(o):
    under = F.struct("o_custkey", "o_orderkey") < F.struct(F.lit(700).cast(dict(o.dtypes)["o_custkey"]), F.lit(5000).cast(dict(o.dtypes)["o_orderkey"]))
    state = F.when(F.col("o_orderstatus") == "F", "final").when(F.col("o_orderstatus") == "O", "open").otherwise("other")
    return o.select("o_orderkey", under.alias("under"), state.alias("state"), F.coalesce(F.nullif(F.col("o_orderkey") % 5, F.lit(0)), F.lit(-1)).alias("rest"))


GAP = f"WITH s AS (SELECT o_custkey, {PRICE} AS v, lead({PRICE}) OVER (PARTITION BY o_custkey ORDER BY {PRICE}) AS nxt FROM orders) SELECT o_custkey, v AS lo, nxt AS hi FROM s WHERE nxt IS NOT NULL QUALIFY row_number() OVER (PARTITION BY o_custkey ORDER BY nxt - v DESC, v) = 1"


@op("C_widest_gap", GAP, "orders")
def _(o):
    """The gap of each customer's prices as a pure array expression."""
    g = o.groupBy("o_custkey").agg(F.collect_list(cents("o_totalprice")).alias("v")).where(F.size("v") > 1)
    return g.select("o_custkey", widest_gap(F.col("v")).alias("g")).select("o_custkey", "g.lo", "g.hi")


# --- user-defined functions and the SQL surface


@op("UD_key_encoding", f"SELECT row_number() OVER (ORDER BY {PRICE}, o_orderkey) - 1 AS pos, o_orderkey FROM orders", "orders")
def _(o):
    """An order-preserving binary key made by an Arrow function sorts like the columns it encodes."""
    @F.arrow_udf("binary")
    def encoded(a: pa.Array, b: pa.Array) -> pa.Array:
        flip = np.uint64(1 << 63)
        both = np.empty((len(a), 2), ">u8")
        for i, x in enumerate((a, b)):
            both[:, i] = x.to_numpy(zero_copy_only=False).astype(np.int64).view(np.uint64) ^ flip
        return pa.array([x.tobytes() for x in both], pa.binary())

    rows = o.select(encoded(cents("o_totalprice"), F.col("o_orderkey").cast("long")).alias("key"), F.col("o_orderkey").alias("arrival"))
    return with_pos(rows, 8).select("pos", F.col("arrival").alias("o_orderkey"))


@op("UD_grouped_gap", GAP.replace("v AS lo, nxt AS hi", "nxt - v AS gap"), "orders")
def _(o):
    """The widest gap as an aggregate function over Arrow arrays; groups are a customer's orders."""
    @F.pandas_udf("long")
    def gap(v: pd.Series) -> int:
        return int(np.diff(np.sort(v.to_numpy())).max()) if len(v) > 1 else -1

    return o.groupBy("o_custkey").agg(gap(cents("o_totalprice")).alias("gap")).where("gap >= 0")


PLAN_SQL = f"""WITH RECURSIVE r AS (SELECT count(DISTINCT arrival // 100) AS runs FROM ({stream_sql("orders")})),
 t(level, runs) AS (SELECT 0, runs FROM r UNION ALL SELECT level + 1, (runs + 9) // 10 FROM t WHERE runs > 10)
 SELECT CAST(level AS INTEGER) AS level, CAST(grp AS INTEGER) AS grp, CAST(least(10, runs - 10 * grp) AS INTEGER) AS inputs FROM (SELECT level, runs, unnest(range((runs + 9) // 10)) AS grp FROM t WHERE runs > 1)"""


@query("UD_merge_plan", PLAN_SQL)
def _(spark, d):
    """Levels and groups of a merge of orders' memory loads, by a table function."""
    @F.udtf(returnType="level int, grp int, inputs int")
    class MergePlan:
        def eval(self, runs: int, fan_in: int):
            for level, groups in enumerate(plan_merge(runs, fan_in)):
                for k, g in enumerate(groups):
                    yield level, k, len(g)

    spark.udtf.register("merge_plan", MergePlan)
    runs = n_runs(generate_runs(stream(spark, d, "orders"), RunConfig(100), "chunk_sort")).select(F.col("n_runs").cast("int").alias("runs"))
    return spark.sql("SELECT p.* FROM {made} r, LATERAL merge_plan(r.runs, 10) p", made=runs)


@query("UD_sorted_runs_sql", f"SELECT o_orderkey % 4 AS stream, CAST(count(*) AS BIGINT) AS n FROM orders GROUP BY 1")
def _(spark, d):
    """Run generation from SQL: a table argument, partitioned by stream and ordered by arrival."""
    @F.udtf(returnType="stream long, run_id int, key long")
    class SortedRuns:
        def __init__(self):
            self.heap, self.run, self.last, self.stream = [], 0, None, None

        def _give(self, new=None):
            tag, key = self.heap[0]
            self.run = max(self.run, tag)
            if new is None:
                heappop(self.heap)
            else:
                heapreplace(self.heap, (self.run + (new < key), new))
            return self.stream, self.run, key

        def eval(self, row):
            self.stream = row["stream"]
            if len(self.heap) < 100:
                self.heap.append((0, row["key"]))
                if len(self.heap) == 100:
                    heapify(self.heap)
            else:
                yield self._give(row["key"])

        def terminate(self):
            heapify(self.heap)
            while self.heap:
                yield self._give()

    spark.udtf.register("sorted_runs", SortedRuns)
    table(spark, d, "orders").select((F.col("o_orderkey") % 4).cast("long").alias("stream"), F.col("o_orderkey").alias("arrival"), cents("o_totalprice").alias("key")).createOrReplaceTempView("order_stream")
    return spark.sql("SELECT stream, count(*) AS n FROM sorted_runs(TABLE(order_stream) PARTITION BY stream ORDER BY arrival) GROUP BY stream")
