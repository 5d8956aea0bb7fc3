"""Scenarios and experiments as queries."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..config import RunConfig
from ..functions import statistics as st
from ..functions.theory import expected_runs
from ..operators.generate import generate_runs
from ..operators.heaps import dual_heap
from ..operators.measures import n_runs, n_runs_of
from ..operators.merge import merge_cost
from ..operators.runstore import choose_pages
from ..plans import experiments as ex
from ..plans import scenarios as sc
from ..sources.folders import scratch
from .base import in_shape, price_ranks, query, ranked, stream, stream_sql, table


@query("scenario_anticorrelated", "SELECT row_number() OVER (ORDER BY (SELECT max(epoch_us(ts)) FROM events) - epoch_us(ts), event_id) - 1 AS pos, event_id AS arrival FROM events")
def _(spark: SparkSession, d: str) -> DataFrame:
    return sc.anticorrelated(table(spark, d, "events"), 100).select("pos", "arrival")


@query("scenario_two_merge_joins", "SELECT row_number() OVER (ORDER BY -o_orderkey) - 1 AS pos, o_orderkey, c_custkey FROM orders JOIN customer ON o_custkey = c_custkey")
def _(spark, d):
    return sc.two_merge_joins(table(spark, d, "orders"), table(spark, d, "customer"), 100).select("pos", "o_orderkey", "c_custkey")


UNION = """WITH j AS (SELECT o_orderkey, count(*) AS lines FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1), m AS (SELECT max(o_orderkey) AS most FROM orders),
 u AS (SELECT o_orderkey AS key, lines FROM j UNION ALL SELECT o_orderkey + most + 1, lines FROM j, m) SELECT row_number() OVER (ORDER BY key) - 1 AS pos, key, lines FROM u"""


@query("scenario_union_of_joins", UNION)
def _(spark, d):
    return sc.union_of_joins(table(spark, d, "orders"), table(spark, d, "lineitem"), 100).select("pos", "key", "lines")


@query("scenario_presorted", "SELECT row_number() OVER (ORDER BY conv_id, turn) - 1 AS pos, conv_id * 1000 + turn AS key FROM conversations")
def _(spark, d):
    return sc.presorted(table(spark, d, "conversations"), 50).select("pos", "key")


@query("scenario_hierarchical", "SELECT row_number() OVER (ORDER BY conv_id, turn DESC) - 1 AS pos, conv_id, turn FROM conversations")
def _(spark, d):
    return sc.hierarchical(table(spark, d, "conversations"), 50).select("pos", "conv_id", "turn")


@query("scenario_names", "SELECT row_number() OVER (ORDER BY c_name, c_custkey) - 1 AS pos, c_name FROM customer")
def _(spark, d):
    rows = table(spark, d, "customer").select(F.col("c_custkey").alias("arrival"), F.col("c_name").alias("key"))
    return sc.sorted_by_runs_text(rows, 100).select("pos", F.col("key").alias("c_name"))


@query("scenario_texts", "SELECT row_number() OVER (ORDER BY encode(text), doc_id) - 1 AS pos, doc_id, md5(text) AS digest FROM documents")
def _(spark, d):
    """Variable-length keys: whole texts."""
    rows = table(spark, d, "documents").select(F.col("doc_id").alias("arrival"), F.col("text").alias("key"))
    out = sc.sorted_by_runs_text(rows, 100)
    return out.select("pos", F.col("arrival").alias("doc_id"), F.md5(F.col("key").cast("binary")).alias("digest"))


@query("scenario_join_sort", "SELECT o_orderkey, o_custkey AS custkey, count(*) AS lines FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY ALL")
def _(spark, d):
    return sc.join_by_runs(table(spark, d, "orders"), table(spark, d, "lineitem"), 100)


# --- experiments; the counts of sorted, reverse and clean inputs follow from theory, the others are measured


@query("table1_run_lengths")
def _(spark, d):
    """Average run length of the baseline and three configurations on five inputs."""
    li = table(spark, d, "lineitem")
    return ex.observe(li, 1000, 10, ex.named_cells(1000))


@query("factor_grid_run_lengths")
def _(spark, d):
    """The crossed design of buffer setup, share, placement and input."""
    return ex.observe(table(spark, d, "lineitem"), 1000, 10, ex.cells_of(1000))


@query("buffer_share_run_lengths")
def _(spark, d):
    shares = (0.002, 0.02, 0.05, 0.1, 0.2, 0.5)
    return ex.observe(table(spark, d, "lineitem"), 1000, 10, ex.cells_of(1000, ("both", "lookahead"), shares, ("mean",), inputs=("random",)))


@query("heuristic_run_lengths")
def _(spark, d):
    """All 30 pairs of rules on random and mixed input."""
    return ex.heuristics(table(spark, d, "lineitem"), 1000, 3)


@query("heuristic_anova")
def _(spark, d):
    return st.anova(ex.heuristics(table(spark, d, "lineitem"), 1000, 3), ["placement", "release", "input"], "avg_run_len_rel")


@query("placement_t_test")
def _(spark, d):
    cells = ex.cells_of(1000, ("both",), (0.02, 0.2), ("random", "mean"), inputs=("random", "mixed"), reps=3)
    return st.t_test(ex.observe(table(spark, d, "lineitem"), 1000, 10, cells), "placement", "avg_run_len_rel")


# Observations for the statistics (setup, share, placement, input, rep, length).
OBS = [(s, b, p, i, r, round(2 - b + (0.5 if p == "mean" else 0) + (0.3 if i == "mixed" else 0) + (0.4 if s == "both" and p == "mean" else 0) + 0.01 * r, 3)) for s in ("both", "lookahead") for b in (0.002, 0.02, 0.2) for p in ("random", "mean") for i in ("random", "mixed") for r in range(3)]
OBS_SQL = "(SELECT setup, CAST(share AS DOUBLE) AS share, placement, input, rep, CAST(y AS DOUBLE) AS y FROM (VALUES {}) v(setup, share, placement, input, rep, y))".format(", ".join(str(o) for o in OBS))
#: Records of a load of orders that go to the upper heap, as a share: by the mean of the whole load or of its first half, or in turn.
PLACED_SQL = f"""WITH l AS (SELECT arrival // 100 AS load, arrival % 100 AS nth, key FROM ({stream_sql("orders")})),
 g AS (SELECT load, count(*) AS n, sum(key) AS s, count(*) FILTER (nth < 50) AS nh, sum(key) FILTER (nth < 50) AS sh FROM l GROUP BY 1),
 y AS (SELECT load, n, CAST(count(*) FILTER (key * n > s) AS DOUBLE) / n AS whole, CAST(count(*) FILTER (key * nh > sh) AS DOUBLE) / n AS half, CAST(n // 2 AS DOUBLE) / n AS turn FROM l JOIN g USING (load) GROUP BY load, n),
 o AS (SELECT 'both' AS setup, 'mean' AS placement, whole AS y FROM y UNION ALL SELECT 'lookahead', 'mean', half FROM y UNION ALL SELECT 'both', 'alternate', turn FROM y UNION ALL SELECT 'lookahead', 'alternate', turn FROM y)"""
ANOVA_SQL = f"""{PLACED_SQL}, g2 AS (SELECT avg(y) AS m, count(*) AS n FROM o),
 a AS (SELECT sum(c * (y - m) * (y - m)) AS ss FROM (SELECT setup, avg(y) AS y, count(*) AS c FROM o GROUP BY 1), g2), b AS (SELECT sum(c * (y - m) * (y - m)) AS ss FROM (SELECT placement, avg(y) AS y, count(*) AS c FROM o GROUP BY 1), g2),
 ab AS (SELECT sum(c * (y - m) * (y - m)) AS ss FROM (SELECT setup, placement, avg(y) AS y, count(*) AS c FROM o GROUP BY 1, 2), g2), t AS (SELECT sum((y - m) * (y - m)) AS ss, any_value(n) AS n FROM o, g2)
 SELECT 'setup' AS source, round(a.ss, 6) AS ss, CAST(1 AS BIGINT) AS df FROM a UNION ALL SELECT 'placement', round(b.ss, 6), 1 FROM b UNION ALL SELECT 'setup:placement', round(ab.ss - a.ss - b.ss, 6), 1 FROM a, b, ab
 UNION ALL SELECT 'residual', round(t.ss - ab.ss, 6), n - 4 FROM t, ab UNION ALL SELECT 'total', round(t.ss, 6), n - 1 FROM t"""


def _placed(orders: DataFrame) -> DataFrame:
    """An observation for each memory load of 100 records, setup and placement rule."""
    w = Window.partitionBy("load")
    early = F.col("arrival") % 100 < 50
    rows = orders.withColumn("load", F.floor(F.col("arrival") / 100))
    rows = rows.withColumns({"n": F.count(F.lit(1)).over(w), "s": F.sum("key").over(w), "nh": F.count_if(early).over(w), "sh": F.sum(F.when(early, F.col("key"))).over(w)})
    upper = lambda n, s: (F.count_if(F.col("key") * F.col(n) > F.col(s)) / F.col("n")).alias(s)
    loads = rows.groupBy("load", "n").agg(upper("n", "s"), upper("nh", "sh")).withColumn("turn", F.floor(F.col("n") / 2) / F.col("n"))
    cells = [("both", "mean", "s"), ("lookahead", "mean", "sh"), ("both", "alternate", "turn"), ("lookahead", "alternate", "turn")]
    return loads.select(F.inline(F.array(*[F.struct(F.lit(a).alias("setup"), F.lit(p).alias("placement"), F.col(c).alias("y")) for a, p, c in cells])))


def _obs(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame(OBS, "setup string, share double, placement string, input string, rep int, y double")


@query("anova_placement", ANOVA_SQL)
def _(spark, d):
    """What placement rule and sample explain of how evenly the heaps fill, over all loads of orders."""
    return st.anova(_placed(stream(spark, d, "orders")), ["setup", "placement"], "y").select("source", "ss", "df")


@query("t_test_placement", f"WITH o AS {OBS_SQL}, g AS (SELECT placement, avg(y) AS m, var_samp(y) AS v, count(*) AS n FROM o GROUP BY 1), p AS (SELECT a.m AS ma, b.m AS mb, a.v AS va, b.v AS vb, a.n AS na, b.n AS nb FROM g a, g b WHERE a.placement = 'mean' AND b.placement = 'random') SELECT 'pooled' AS test, round(ma, 6) AS mean_a, round(mb, 6) AS mean_b, round((ma - mb) / sqrt(((na - 1) * va + (nb - 1) * vb) / (na + nb - 2) * (1.0 / na + 1.0 / nb)), 5) AS t, true AS rejected FROM p UNION ALL SELECT 'welch', round(ma, 6), round(mb, 6), round((ma - mb) / sqrt(va / na + vb / nb), 5), true FROM p")
def _(spark, d):
    return st.t_test(_obs(spark), "placement", "y").select("test", "mean_a", "mean_b", F.round("t", 5).alias("t"), "rejected")


#: Share of a memory of 100 records that buffers take, and the load that is left.
LOADS = [(0.02, 98), (0.05, 95), (0.1, 90), (0.2, 80), (0.5, 50)]


@query("buffer_share_fit", f"WITH o AS (SELECT share, CAST(count(*) AS DOUBLE) / (count(DISTINCT arrival // load) * 100) AS y FROM ({stream_sql('orders')}), (SELECT CAST(a AS DOUBLE) AS share, b AS load FROM (VALUES {', '.join(map(str, LOADS))}) v(a, b)) GROUP BY share) SELECT round(regr_slope(y, share), 6) AS slope, round(regr_intercept(y, share), 6) AS intercept, round(regr_r2(y, share), 6) AS r2, count(*) AS n FROM o")
def _(spark, d):
    """Run length in memories against the share of the memory that buffers take from memory loads of orders."""
    ids = spark.createDataFrame([(i, share) for i, (share, _) in enumerate(LOADS)], "sorter_id int, share double")
    rows = stream(spark, d, "orders").crossJoin(F.broadcast(ids.select("sorter_id")))
    runs = generate_runs(rows, RunConfig(100), "chunk_sort", configs={i: (RunConfig(load), "chunk_sort") for i, (_, load) in enumerate(LOADS)})
    obs = n_runs(runs).join(F.broadcast(ids), "sorter_id").select("share", (F.col("n_records") / (F.col("n_runs") * 100)).alias("y"))
    return st.line_fit(obs, "share", "y")


def _times(spark: SparkSession, d: str, grid: list[tuple[str, list[float], list[int], int]]) -> DataFrame:
    """Sorts of lineitem's price ranks in a shape, of these shares of the table in order of arrival."""
    rows, ranks = [], price_ranks(spark, d)
    with scratch(spark) as folder:
        for i, (shape, shares, memories, s) in enumerate(grid):
            in_shape(ranks, shape, s).write.parquet(f"{folder}/{i}")
            whole = spark.read.parquet(f"{folder}/{i}")
            n = whole.count()
            for size in (round(n * x) for x in shares):
                rows += ex.time_sorts(whole.where(F.col("arrival") < size), {"shape": shape, "sections": s}, size, memories, f"{folder}/{i}-sorts")
    schema = "shape string, n long, m long, method string, runs long, avg_run_len_rel double, passes long, run_generation_s double, total_s double, native_s double, records_per_s double, speedup double, sections int"
    return spark.createDataFrame([tuple(r[c.split()[0]] for c in schema.split(", ")) for r in rows], schema)


@query("time_by_memory")
def _(spark, d):
    """Seconds, run lengths and executed passes of both methods as memory grows, random and mixed input."""
    return _times(spark, d, [(shape, [1.0], [100, 1000, 10_000, 100_000], 50) for shape in ("random", "mixed")])


@query("time_by_input_size")
def _(spark, d):
    """The same as the input grows to the whole table, for random, mixed, falling and sorted input."""
    return _times(spark, d, [(shape, [0.1, 0.5, 1.0], [1000], 50) for shape in ("random", "mixed", "reverse", "sorted")])


@query("time_by_sections")
def _(spark, d):
    """The same for alternating input, by its number of sections."""
    return _times(spark, d, [("alternating", [1.0], [1000], s) for s in (2, 10, 50, 200, 600)])


@query("time_by_fan_in")
def _(spark, d):
    """Seconds to merge 400 sorted runs, by fan-in, with what each fan-in reads and opens."""

    out = []
    with scratch(spark) as folder:
        rows = ranked(spark, d, "random")
        n = rows.count()
        generate_runs(rows, RunConfig(max(3, -(-n // 400))), "chunk_sort").write.parquet(f"{folder}/runs")
        runs = spark.read.parquet(f"{folder}/runs")
        for f in (2, 4, 8, 10, 16, 32, 64, 400):
            began = time.perf_counter()
            _, count, passes = ex.merge_passes(runs, f, f"{folder}/{f}")
            seconds = time.perf_counter() - began
            out.append((f, seconds, passes, n * passes, merge_cost(count, f, n)["opens"]))
    return spark.createDataFrame(out, "fan_in int, seconds double, passes long, moved long, opens long")


@query("heap_trajectory")
def _(spark, d):
    """Sizes of the two heaps and the gap buffer, every hundredth step, on alternating input."""

    keys = [k for s in range(6) for k in (range(1000) if s % 2 == 0 else range(1000, 0, -1))]
    seen: list[dict] = []
    for _ in dual_heap(((k, None) for k in keys), RunConfig(100, buffer_share=0.2), 1, seen.append):
        pass
    rows = [(i, t["run"], t["lower"], t["upper"], t["gap"], t["ahead"]) for i, t in enumerate(seen) if i % 100 == 0]
    return spark.createDataFrame(rows, "step long, run int, lower int, upper int, gap int, ahead int")


@query("theory_run_counts", "SELECT shape, method, CAST(CASE WHEN method = 'dual_heap' OR shape = 'sorted' THEN 1 ELSE ceil(n / 240.0) END AS BIGINT) AS expected, true AS as_measured FROM (SELECT count(*) AS n FROM lineitem), (VALUES ('sorted'), ('reverse')) s(shape), (VALUES ('single_heap'), ('dual_heap')) m(method)")
def _(spark, d):
    """Predicted and measured numbers of runs of sorted and falling input."""

    out = []
    for shape in ("sorted", "reverse"):
        for method in ("single_heap", "dual_heap"):
            got = n_runs_of(generate_runs(ranked(spark, d, shape), RunConfig(240), method, counts=True)).first()
            want = expected_runs(shape, method, got["n_records"], 240)
            out.append((shape, method, int(want), got["n_runs"] == want))
    return spark.createDataFrame(out, "shape string, method string, expected long, as_measured boolean")


@query("pages_per_file", "SELECT CAST(m AS BIGINT) AS memory, pages FROM (VALUES (1000, 2), (100000, 20), (10000000, 1000), (1000000000, 1000)) v(m, pages)")
def _(spark, d):
    """Pages per backward file chosen for expected runs of twice the memory, 1,024 records to a page."""

    return spark.createDataFrame([(m, choose_pages(2 * m, 1024)) for m in (1000, 100_000, 10_000_000, 1_000_000_000)], "memory long, pages int")
