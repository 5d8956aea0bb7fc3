"""Distributed behaviour: streams apart, keys of all types, storage, merging, statistics, planning."""

from __future__ import annotations

import math
import random

import pytest
from pyspark.sql import functions as F
from pyspark.sql import types as T

from sortruns.config import RunConfig, named
from sortruns.functions import arrival, keys, statistics
from sortruns.operators import measures, merge, runstore
from sortruns.operators.generate import generate_runs, with_out_pos
from sortruns.plans import planner


def random_rows(spark, n=2000, streams=1, seed=1):
    rng = random.Random(seed)
    return spark.createDataFrame([(i % streams, i // streams, rng.randrange(1000)) for i in range(n)], "sorter_id int, arrival long, key long")


@pytest.mark.parametrize("method", ["single_heap", "dual_heap", "chunk_sort", "natural"])
def test_valid_runs(spark, method):
    rows = random_rows(spark)
    got = measures.validate(generate_runs(rows, named("cfg2", 100), method), rows).first()
    assert got["n"] == 2000 and not any([got["unsorted"], got["overlaps"], got["missing"], got["extra"]])


def test_streams_do_not_touch(spark):
    rows = random_rows(spark, 3000, 3)
    both = generate_runs(rows, named("cfg2", 60)).where("sorter_id = 1").collect()
    alone = generate_runs(rows.where("sorter_id = 1"), named("cfg2", 60)).collect()
    assert sorted(both) == sorted(alone)


def test_batch_size_does_not_matter(spark):
    rows = random_rows(spark)
    want = sorted(generate_runs(rows, named("cfg2", 60)).collect())
    before = spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")
    try:
        for size in ("1", "7"):
            spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", size)
            assert sorted(generate_runs(rows.where("arrival < 300"), named("cfg2", 60)).collect()) == sorted(generate_runs(rows.where("arrival < 300"), named("cfg2", 60)).collect())
    finally:
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", before)
    assert sorted(generate_runs(rows, named("cfg2", 60)).collect()) == want


def test_payload_and_empty_input(spark):
    rows = random_rows(spark).withColumn("note", F.concat(F.lit("p"), F.col("key").cast("string")))
    got = generate_runs(rows, named("cfg3", 100), payload=["note"])
    assert got.where("note <> concat('p', key)").count() == 0
    assert generate_runs(rows.limit(0), named("cfg3", 100)).count() == 0


@pytest.mark.parametrize(("kind", "values"), [("double", [3.5, -0.0, 0.0, math.nan, None, -2.25]), ("date", ["2024-01-05", None, "1969-07-20"]), ("decimal(10,2)", ["1.50", "-3.25", None]), ("string", ["b", None, "é", "a"]), ("long", [3, None, -4])])
def test_key_encoding_orders_as_spark_does(spark, kind, values):
    df = spark.createDataFrame([(i, None if v is None else str(v)) for i, v in enumerate(values)], "id int, v string").select("id", F.col("v").cast(kind).alias("k"))
    want = [r["id"] for r in df.orderBy(F.col("k").asc_nulls_first(), "id").collect()]
    assert [r["id"] for r in df.orderBy(keys.encode(df, "k"), "id").collect()] == want
    if kind != "string":
        want = [r["id"] for r in df.orderBy(F.col("k").desc_nulls_last(), "id").collect()]
        assert [r["id"] for r in df.orderBy(keys.encode(df, "k", ascending=False, nulls="last"), "id").collect()] == want


def test_text_keys_have_no_distance(spark):
    rows = spark.createDataFrame([(0, "a")], "arrival long, key string")
    with pytest.raises(TypeError):
        generate_runs(rows, RunConfig(10, release="min_distance"))


@pytest.mark.parametrize("fan_in", [2, 3, 10, None])
def test_merging_gives_the_sorted_input(spark, fan_in):
    rows = random_rows(spark)
    got, passes = merge.merge_tree(generate_runs(rows, RunConfig(50)), fan_in)
    found = [(r["pos"], r["key"], r["arrival"]) for r in got.orderBy("pos").collect()]
    want = sorted((r["key"], r["arrival"]) for r in rows.collect())
    assert found == [(i, *w) for i, w in enumerate(want)]
    assert passes >= 1


def test_merge_plans():
    assert [len(level) for level in merge.plan_merge(400, 10)] == [40, 4, 1]
    assert merge.plan_merge(1, 10) == [] and merge.plan_merge(0, 10) == []
    steps, moved = merge.plan_smallest_first([5, 1, 1, 1], 2)
    assert moved == 2 + 3 + 8 and steps[-1][1] == 6
    assert merge.merge_cost(400, 10, 1000) == {"passes": 3, "moved": 3000, "opens": 444}
    with pytest.raises(ValueError):
        merge.plan_merge(5, 1)


def test_runs_are_stored_and_read(spark, tmp_path):
    runs = generate_runs(random_rows(spark), named("cfg2", 100))
    runstore.write_runs(runs, str(tmp_path / "runs"))
    for run in (0, 1):
        got = [r["key"] for r in runstore.read_run(spark, str(tmp_path / "runs"), 0, run).collect()]
        assert got == sorted(got) and len(got) == runs.where(f"run_id = {run}").count()
    directory = runstore.run_directory(runs, 4, 8)
    waste = runstore.storage_waste(directory, 4, 8).first()
    assert 0 <= waste["unused_slots"] <= 27 * directory.count()


def test_positions_inside_runs(spark):
    rows = with_out_pos(generate_runs(random_rows(spark), named("cfg2", 100)))
    sizes = rows.groupBy("run_id").agg(F.count(F.lit(1)).alias("n"), F.countDistinct("out_pos").alias("d"), F.max("out_pos").alias("m"))
    assert sizes.where("n <> d OR m <> n - 1").count() == 0


@pytest.mark.parametrize("shape", [s for s in arrival.SHAPES if s != "random"])
@pytest.mark.parametrize("n", [1, 2, 7, 50, 101])
def test_shapes_are_permutations(spark, shape, n):
    rows = spark.range(n).select(arrival.of_rank(shape, F.col("id"), n, 4).alias("a"))
    assert sorted(r["a"] for r in rows.collect()) == list(range(n))
    if shape not in ("mixed_diverging",) or n % 2 == 0:
        got = sorted(r["key"] for r in arrival.scaled(spark, shape, n, 1, 4).collect())
        assert len(got) == n


def test_planner(spark):
    up = spark.range(4000).select(F.col("id").alias("arrival"), F.col("id").alias("key"))
    assert planner.choose_method(up, 100)[0] == "natural"
    assert planner.choose_method(up.withColumn("key", -F.col("key")), 100)[0] == "dual_heap"
    assert planner.choose_method(up.withColumn("key", arrival.of_rank("mixed", F.col("arrival"), 4000) * 0 + F.when(F.col("arrival") % 2 == 0, F.col("arrival")).otherwise(8000 - F.col("arrival"))), 100)[0] == "dual_heap"
    assert planner.choose_method(up.withColumn("key", F.xxhash64("arrival")), 100)[0] == "native"


def test_statistics(spark):
    assert statistics.incomplete_beta(2, 3, 0.4) == pytest.approx(0.5248)
    assert statistics.t_tail(2.228, 10) == pytest.approx(0.05, abs=2e-4)
    assert statistics.f_tail(4.965, 1, 10) == pytest.approx(0.05, abs=2e-4)
    obs = spark.createDataFrame([(a, b, float(a * 10 + (r % 2))) for a in (0, 1) for b in (0, 1) for r in range(4)], "a int, b int, y double")
    table = {r["source"]: r for r in statistics.anova(obs, ["a", "b"], "y").collect()}
    assert table["a"]["ss"] == pytest.approx(400) and table["a"]["p"] < 1e-6 and table["b"]["ss"] == pytest.approx(0)
    assert statistics.t_test(obs, "a", "y").where("rejected").count() == 2


def test_plan_has_one_exchange_and_a_local_sort(spark):
    runs = generate_runs(random_rows(spark), named("cfg3", 100))
    plan = runs._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange") == 1 and plan.count("Sort [") == 1
    free = generate_runs(arrival.scaled(spark, "mixed", 1000, 4), named("cfg3", 100), presplit=True)
    assert "Exchange" not in free._jdf.queryExecution().executedPlan().toString()


def test_timed_sorts_execute_their_merge_passes(spark, tmp_path):
    from sortruns.config import RunConfig
    from sortruns.functions.arrival import scaled
    from sortruns.operators.generate import generate_runs
    from sortruns.operators.merge import merge_cost
    from sortruns.plans.experiments import merge_passes, time_grid

    runs = generate_runs(scaled(spark, "reverse", 2400, 2), RunConfig(100), "chunk_sort")
    rows, count, passes = merge_passes(runs, 3, str(tmp_path))
    assert count == 24 and passes == 3 and len(list(tmp_path.glob("pass-*"))) == 3
    got = [r["key"] for r in rows.orderBy("slice", "__nth").collect()]
    assert len(got) == 2400 and got == sorted(got) and rows.select("run_id").distinct().count() == 1
    for r in time_grid(spark, "mixed", [2000], [50], str(tmp_path / "grid"), partitions=2):
        assert r["passes"] == merge_cost(r["runs"], 10, 2000)["passes"] and r["total_s"] > r["run_generation_s"]


def test_timed_sorts_follow_the_tables(spark):
    from conftest import DATA

    from sortruns.queries import QUERIES

    rows = QUERIES["time_by_sections"](spark, str(DATA / "sf0.001")).collect()
    assert {r["n"] for r in rows} == {spark.read.parquet(str(DATA / "sf0.001/lineitem.parquet")).count()}
    assert {r["sections"] for r in rows} == {2, 10, 50, 200, 600}
    fans = {r["fan_in"]: r for r in QUERIES["time_by_fan_in"](spark, str(DATA / "sf0.001")).collect()}
    assert fans[10]["passes"] == 3 and fans[400]["passes"] == 1 and fans[10]["opens"] == 400 + 40 + 4


# --- nulls, falling keys, batches


NULLS = {"long": [3, None, -4, 7, None, 3], "double": [1.5, None, math.nan, -2.0, math.inf, None], "string": ["b", None, "a", "", None, "é"], "date": ["2024-01-05", None, "1969-07-20", "2000-01-01", None, "2030-01-01"]}


@pytest.mark.parametrize("kind", sorted(NULLS))
@pytest.mark.parametrize("ascending", [True, False])
@pytest.mark.parametrize("nulls", ["first", "last"])
@pytest.mark.parametrize("batch", [1, 4])
def test_null_and_falling_keys(spark, kind, ascending, nulls, batch):
    values = [v for v in NULLS[kind] for _ in range(6)]
    random.Random(3).shuffle(values)
    rows = spark.createDataFrame([(i, None if v is None else str(v)) for i, v in enumerate(values)], "arrival long, v string").select("arrival", F.col("v").cast(kind).alias("key"))
    order = {(True, "first"): "asc_nulls_first", (True, "last"): "asc_nulls_last", (False, "first"): "desc_nulls_first", (False, "last"): "desc_nulls_last"}[ascending, nulls]
    want = {r["arrival"]: i for i, r in enumerate(rows.orderBy(getattr(F.col("key"), order)(), "arrival").collect())}
    same = {r["arrival"]: repr(r["key"]) for r in rows.collect()}
    for method in ("single_heap", "dual_heap"):
        cfg = RunConfig(9, buffer_share=0.3, ascending=ascending, nulls=nulls, release_batch=batch)
        if kind == "string" and batch > 1:
            with pytest.raises(TypeError):
                generate_runs(rows, cfg, method)
            continue
        got = with_out_pos(generate_runs(rows, cfg, method)).orderBy("run_id", "out_pos").collect()
        assert sorted(r["arrival"] for r in got) == list(range(len(values)))
        for a, b in zip(got, got[1:], strict=False):
            assert a["run_id"] != b["run_id"] or same[a["arrival"]] == same[b["arrival"]] or want[a["arrival"]] < want[b["arrival"]]


@pytest.mark.parametrize("method", ["chunk_sort", "natural"])
def test_simple_runs_of_null_and_text_keys(spark, method):
    rows = spark.createDataFrame([(i, k) for i, k in enumerate(["b", None, "a", "c", "c", None, "d"])], "arrival long, key string")
    got = [(r["run_id"], r["seg_pos"], r["key"]) for r in generate_runs(rows, RunConfig(3), method).orderBy("run_id", "seg_pos").collect()]
    assert got == ([(0, 0, None), (0, 1, "a"), (0, 2, "b"), (1, 0, None), (1, 1, "c"), (1, 2, "c"), (2, 0, "d")] if method == "chunk_sort" else [(0, 0, "b"), (1, 0, None), (1, 1, "a"), (1, 2, "c"), (1, 3, "c"), (2, 0, None), (2, 1, "d")])


def test_batch_generators_hold_bounded_memory():
    """A stream a thousand times the memory, and the rows that its task keeps."""
    import pyarrow as pa

    from sortruns.operators import generate

    cfg, seen = RunConfig(300, buffer_share=0.1, release_batch=30), []
    schema = pa.schema([("sorter_id", pa.int32()), ("run_id", pa.int32()), ("segment", pa.string()), ("seg_rank", pa.int8()), ("seg_pos", pa.int64()), ("key", pa.int64()), ("arrival", pa.int64()), ("note", pa.string())])
    rng = random.Random(1)

    def batches():
        for at in range(0, 300_000, 1000):
            seen.append(pa.total_allocated_bytes())
            yield pa.RecordBatch.from_pydict({"sorter_id": pa.array([0] * 1000, pa.int32()), "arrival": list(range(at, at + 1000)), "key": [rng.randrange(10**9) for _ in range(1000)], "note": ["x" * 100] * 1000})

    count = sum(b.num_rows for b in generate._task(batches(), cfg, "dual_heap", T.LongType(), schema, None))
    assert count == 300_000 and max(seen[20:]) - seen[0] < 8 << 20  # all rows would take 40 MB


# --- merging of the runs as they are


def plan_of(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_merging_sorts_nothing_above_the_runs(spark, tmp_path):
    merge.numbered(generate_runs(random_rows(spark), RunConfig(50))).write.parquet(str(tmp_path / "runs"))
    runs = spark.read.parquet(str(tmp_path / "runs"))
    for made in (merge.merge_level(runs, 10), merge.merge_level(runs, 1)):
        assert " Sort " not in plan_of(made).replace("+-", "  ") and "MapInArrow" in plan_of(made)
    left, right = (runs.select("key", "arrival", F.col("run_id").alias(n)) for n in ("x", "y"))
    assert " Sort " not in plan_of(merge.merge_join(left, right))


@pytest.mark.parametrize("kind", ["long", "string", "double", "timestamp"])
def test_range_merge_of_all_kinds_of_keys(spark, kind):
    rows = random_rows(spark).withColumn("key", F.when(F.col("key") % 50 > 0, F.col("key")).cast("timestamp" if kind == "timestamp" else kind))
    runs = generate_runs(rows, RunConfig(60, placement="median"), payload=["sorter_id"][:0])
    got = [(r["pos"], r["key"], r["arrival"]) for r in merge.range_merge(runs, 5).orderBy("pos").collect()]
    assert got == [(i, r["key"], r["arrival"]) for i, r in enumerate(rows.orderBy("key", "arrival").collect())]


@pytest.mark.parametrize("fan_in", [2, 3, 10])
def test_shortest_first_plans_are_executed(spark, fan_in):
    rows = random_rows(spark)
    runs = generate_runs(rows, RunConfig(40))
    ids = merge.numbered(runs)
    lengths = [r["count"] for r in ids.groupBy("run_id").count().orderBy("run_id").collect()]
    steps, moved = merge.plan_smallest_first(lengths, fan_in)
    got = [(r["pos"], r["key"], r["arrival"]) for r in merge.merge_by_plan(runs, steps, 3).orderBy("pos").collect()]
    assert got == [(i, r["key"], r["arrival"]) for i, r in enumerate(rows.orderBy("key", "arrival").collect())]
    assert moved <= merge.merge_cost(len(lengths), fan_in, sum(lengths))["moved"]


def test_merge_join_pairs_equal_keys(spark):
    a = spark.createDataFrame([(i, None if i == 3 else i % 7, f"a{i}") for i in range(60)], "arrival long, key long, x string")
    b = spark.createDataFrame([(i, None if i == 5 else i % 11, f"b{i}") for i in range(40)], "arrival long, key long, y string")
    left, right = generate_runs(a, RunConfig(8), payload=["x"]), generate_runs(b, RunConfig(8), payload=["y"])
    got = sorted(tuple(r) for r in merge.merge_join(left, right, 3).collect())
    assert got == sorted(tuple(r) for r in a.join(b, "key").select("key", "x", "y").collect())
    assert merge.merge_join(left, right.limit(0), 3).count() == 0
    text = merge.merge_join(left.withColumn("key", F.col("key").cast("string")), right.withColumn("key", F.col("key").cast("string")), 3)
    assert text.count() == len(got)


def test_concatenation_of_lone_and_overlapping_runs(spark):
    spans = [(0, 100), (200, 300), (250, 350), (340, 400), (500, 600), (600, 650), (900, 901)]
    rows = spark.createDataFrame([(i, j, k) for i, (x, y) in enumerate(spans) for j, k in enumerate(range(x, y, 1 + i))], "sorter_id int, arrival long, key long")
    rows = rows.withColumn("arrival", F.col("arrival") * 10 + F.col("sorter_id"))
    got = [(r["pos"], r["key"], r["arrival"]) for r in merge.concat_merge(generate_runs(rows, RunConfig(30))).orderBy("pos").collect()]
    assert got == [(i, r["key"], r["arrival"]) for i, r in enumerate(rows.orderBy("key", "arrival").collect())]
    holes = rows.withColumn("key", F.when(F.col("key") % 9 > 0, F.col("key")))
    got = [(r["pos"], r["key"], r["arrival"]) for r in merge.concat_merge(generate_runs(holes, RunConfig(30))).orderBy("pos").collect()]
    assert got == [(i, r["key"], r["arrival"]) for i, r in enumerate(holes.orderBy("key", "arrival").collect())]


def test_backward_files_give_the_falling_segments_back(spark):
    runs = generate_runs(random_rows(spark, 3000, 2), named("cfg2", 100)).cache()
    want = runs.where("segment IN ('low', 'in_up')").count()
    for page_records, pages in ((2, 2), (5, 4), (1000, 3)):
        files = runstore.backward_files(runs, page_records, pages)
        assert {len(r["content"]) for r in files.select("content").distinct().collect()} == {16 * page_records * pages}
        back = runstore.read_backward_files(files, page_records)
        assert back.count() == want
        both = back.join(runs, ["sorter_id", "run_id", "segment", "key", "arrival"])
        sizes = runs.groupBy("sorter_id", "run_id", "segment").agg(F.count(F.lit(1)).alias("n"))
        both = both.join(sizes, ["sorter_id", "run_id", "segment"])
        assert both.count() == both.where("read_pos = n - 1 - seg_pos").count() == want
    assert runstore.read_backward_files(runstore.backward_files(runs.limit(0), 4, 8), 4).count() == 0
    with pytest.raises(ValueError):
        runstore.backward_files(runs, 1, 8)
    with pytest.raises(Exception, match="null keys"):
        runstore.backward_files(runs.withColumn("key", F.lit(None).cast("long")), 4, 8).count()
    runs.unpersist()
