"""Queries on rows that the small tables lack."""

from __future__ import annotations

import random
import threading
import time
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest
from conftest import DATA
from oracle import compare, connection, rows
from pyspark.sql import functions as F
from pyspark.sql import types as T

from sortruns.config import PLACEMENTS, RELEASES, SETUPS, RunConfig, named
from sortruns.functions.arrival import worked15
from sortruns.operators import generate, heaps, measures, merge, numbers
from sortruns.operators.generate import generate_runs
from sortruns.operators.measures import n_runs, n_runs_of
from sortruns.plans import experiments
from sortruns.queries import ORACLES, QUERIES, engine
from sortruns.sources import folders, streams


def test_arrays_multiply_in_single_precision(spark, tmp_path):
    """-0.337 as a float is under -0.337, a thousand times it as a float is -337."""
    rows = [(i, [x] * 8) for i, x in enumerate([-0.337, 0.337, -0.001, 0.2])]
    spark.createDataFrame(rows, "vec_id long, embedding array<float>").coalesce(1).write.parquet(str(tmp_path / "t"))
    next((tmp_path / "t").glob("*.parquet")).rename(tmp_path / "embeddings.parquet")
    compare(spark, connection(tmp_path), tmp_path, QUERIES["C_arrays"], ORACLES["C_arrays"])


@pytest.mark.parametrize("name", ["R_data_source", "UD_merge_plan", "anova_placement", "buffer_share_fit", "dh_full_example_trace"])
def test_results_come_from_the_tables(spark, name):
    folder = DATA / "sf0.01"
    compare(spark, connection(folder), folder, QUERIES[name], ORACLES[name])
    one, other = ([tuple(r) for r in QUERIES[name](spark, str(DATA / sf)).collect()] for sf in ("sf0.001", "sf0.01"))
    assert sorted(map(repr, one)) != sorted(map(repr, other))


def test_worked_example_of_both_buffers(spark):
    found = engine._trace(generate_runs(worked15(spark), engine.TRACED))
    want = connection(DATA / "sf0.001").execute(engine.FULL)
    columns = [c[0] for c in want.description]
    assert rows(found.collect(), found.columns) == rows(want.fetchall(), columns)


@pytest.mark.parametrize("cfg, method", [(RunConfig(20, buffer_share=0.2), "dual_heap"), (RunConfig(20), "single_heap"), (RunConfig(20), "chunk_sort"), (RunConfig(3), "natural"), (RunConfig(20, release_batch=4), "dual_heap"), (RunConfig(400, memory_unit="bytes"), "single_heap"), (RunConfig(20, ascending=False), "dual_heap")])
def test_counts_are_those_of_the_runs(spark, cfg, method):
    rows = [(s, i, None if i % 50 == 7 else (i * 7919) % 501) for s in range(3) for i in range(300 + s)]
    df = spark.createDataFrame(rows, "sorter_id int, arrival long, key long")
    runs, counts = generate_runs(df, cfg, method), generate_runs(df, cfg, method, counts=True)
    want = sorted(tuple(r) for r in runs.groupBy("sorter_id", "run_id").count().collect())
    assert want == sorted(tuple(r) for r in counts.collect())
    assert sorted(n_runs(runs).collect()) == sorted(n_runs_of(counts).collect())


def test_cells_are_dealt_by_more_than_one_task(spark):
    """Copies of a ranked stream for all cells come from several tasks, though one task ranks."""
    from sortruns.queries.base import ranked

    made = engine._many(spark, ranked(spark, str(DATA / "sf0.001"), "sorted"), [({"a": 1}, RunConfig(240), "dual_heap")])
    plan = made._jdf.queryExecution().executedPlan().toString()
    assert "hashpartitioning(arrival" in plan


def test_tables_are_ranked_in_ranges(spark):
    """A window without a partition ranked the table in one task."""
    from sortruns.queries.base import ranked, ranked_sql

    folder = DATA / "sf0.01"
    for shape in ("random", "mixed", "alternating"):
        plan = ranked(spark, str(folder), shape)._jdf.queryExecution().executedPlan().toString()
        assert "row_number" not in plan
        compare(spark, connection(folder), folder, lambda s, d, shape=shape: ranked(s, d, shape), ranked_sql(shape))


def _input(rng: random.Random, n: int, span: int) -> list[int]:
    keys = [rng.randint(-span, span) for _ in range(n)]
    ranks = sorted(keys)
    return rng.choice([keys, ranks, ranks[::-1], [ranks[i // 2] if i % 2 == 0 else ranks[-1 - i // 2] for i in range(n)]])


@pytest.mark.parametrize("seed", range(200))
def test_whole_numbers_leave_as_from_the_heaps(seed):
    rng = random.Random(seed)
    keys = _input(rng, rng.choice([0, 1, 5, 40, 600]), rng.choice([3, 50, 10**6, 2**60]))
    cfg = RunConfig(rng.choice([4, 10, 24, 100]), rng.choice(["both", "lookahead", "gap", "none"]), rng.choice([0, 0.02, 0.2, 0.5]))
    piece = rng.choice([1, 7, 1000])
    pieces = [np.array(keys[i : i + piece], np.int64) for i in range(0, len(keys), piece)]
    stream = list(zip(keys, range(len(keys)), strict=True))
    for made, want in ((numbers.single(pieces, cfg.memory), heaps.single_heap(iter(stream), cfg.memory)), (numbers.dual(pieces, cfg, seed), heaps.dual_heap(iter(stream), cfg, seed))):
        got = [(i, code // 4, code % 4) for ids, codes in made for i, code in zip(ids, codes, strict=True)]
        assert got == [(row, run, segment) for run, segment, _, _, row in want]


@pytest.mark.parametrize("cfg, method", [(named("cfg3", 100), "dual_heap"), (RunConfig(30), "single_heap"), (RunConfig(30, nulls="last"), "dual_heap")])
def test_rows_of_whole_numbers_are_those_record_by_record(spark, monkeypatch, cfg, method):
    rows = [(s, i, None if i % 50 == 7 else (i * 7919) % 501, f"p{i}") for s in range(2) for i in range(1500)]
    df = spark.createDataFrame(rows, "sorter_id int, arrival long, key long, note string")
    want = sorted(generate_runs(df.withColumn("key", F.col("key").cast("double")), cfg, method, ["note"]).collect())
    got = sorted(generate_runs(df, cfg, method, ["note"]).collect())
    assert [(*r[:5], r["arrival"], r["note"]) for r in got] == [(*r[:5], r["arrival"], r["note"]) for r in want]


def test_rows_of_small_batches_are_taken_together(monkeypatch):
    """Rows were taken from the table for every batch of 16."""
    calls, released = [], generate._released
    monkeypatch.setattr(generate, "_released", lambda *a: calls.append(1) or released(*a))
    batch = pa.RecordBatch.from_pydict({"sorter_id": pa.array([0] * 5000, pa.int32()), "arrival": range(5000), "key": _input(random.Random(1), 5000, 10**6)})
    kinds = [("sorter_id", pa.int32()), ("run_id", pa.int32()), ("segment", pa.string()), ("seg_rank", pa.int8()), ("seg_pos", pa.int64()), ("key", pa.int64()), ("arrival", pa.int64())]
    made = generate._by_batch(0, iter([batch]), RunConfig(240, release_batch=16), "dual_heap", pa.schema(kinds))
    assert sum(b.num_rows for b in made) == 5000 and len(calls) <= 2


def test_runs_are_made_once_to_be_judged(spark, tmp_path):
    """Order, spans and both differences each made the runs anew."""
    rows = spark.range(2000).select(F.col("id").alias("arrival"), (F.col("id") * 7919 % 2003).alias("key"))
    runs = generate_runs(rows, RunConfig(100))
    made = spark.sparkContext.accumulator(0)

    def counted(batches):
        for b in batches:
            made.add(b.num_rows)
            yield b

    found = measures.validate(runs.mapInArrow(counted, runs.schema), rows).first()
    assert tuple(found) == (2000, 0, 0, 0, 0) and made.value == 2000


def test_judging_finds_what_is_wrong_where_blocks_meet(spark, monkeypatch):
    monkeypatch.setattr(measures, "BLOCK", 3)
    keys = [1, 2, 3, 2, 5, 6, 7, 6, 9, 9]  # down at 3, where blocks meet, and at 7
    runs = spark.createDataFrame([(0, 0, "up", 3, i, k, i) for i, k in enumerate(keys)], "sorter_id int, run_id int, segment string, seg_rank int, seg_pos long, key long, arrival long")
    source = spark.createDataFrame([(i, k) for i, k in enumerate(keys[:9])] + [(8, 9), (50, 1), (50, 1)], "arrival long, key long")
    assert tuple(measures.validate(runs, source).first()) == (10, 2, 0, 3, 1)


def _level(spark, folder, slices: int):
    rows = [(r, k * 7 + r, k, s) for s in range(slices) for r in range(4) for k in range(s * 1000, s * 1000 + 40)]
    spark.createDataFrame(rows, "run_id int, key long, arrival long, slice int").withColumn("__nth", F.lit(0).cast("long")).write.parquet(folder)
    return spark.read.parquet(folder)


def test_each_slice_has_its_own_task_in_later_passes(spark, tmp_path):
    """A hash of the slice left tasks idle and gave others several slices."""
    rows = merge.merge_level(_level(spark, str(tmp_path / "level"), 8), 2, 8)
    found = {tuple(r) for r in rows.select("slice", F.spark_partition_id().alias("task")).collect()}
    assert len(found) == len({task for _, task in found}) == 8


def test_runs_of_one_stream_are_stored_in_several_files(spark, tmp_path, monkeypatch):
    """The first pass read all runs in one task: a stream was one file of one row group."""
    monkeypatch.setattr(experiments, "FILE", 500)
    rows = spark.range(2400).select(F.col("id").alias("arrival"), (F.col("id") * 7919 % 2399).alias("key"))
    found = experiments.time_sorts(rows, {}, 2400, [100], str(tmp_path))
    for r in found:
        assert len(list((tmp_path / f"2400-100-{r['method']}/runs").glob("*.parquet"))) >= 5
        done = spark.read.parquet(str(tmp_path / f"2400-100-{r['method']}/pass-{r['passes']}"))
        assert set(done.columns) == {"run_id", "key", "arrival", "slice", "__nth"}
        got = [tuple(x) for x in done.orderBy("slice", "__nth").select("key", "arrival").collect()]
        assert got == sorted((i * 7919 % 2399, i) for i in range(2400))


@pytest.mark.parametrize("runs, numbers_of", [([(0, 0), (0, 1), (2, 0), (2, 1), (2, 2)], [0, 1, 2, 3, 4]), ([(0, 1), (0, 4), (3, 0)], [0, 1, 2]), ([(1, 0)], [0]), ([], [])])
def test_runs_of_all_streams_get_consecutive_numbers(spark, runs, numbers_of):
    rows = spark.createDataFrame([(s, r, "up", 3, i, i, i) for s, r in runs for i in range(3)], "sorter_id int, run_id int, segment string, seg_rank int, seg_pos long, key long, arrival long")
    found, count = merge.consecutive(rows)
    assert count == len(runs) and sorted(x["run_id"] for x in found.collect()) == [i for i in numbers_of for _ in range(3)]


def test_shapes_of_a_study_share_their_ranks(spark, monkeypatch):
    """The table was ranked anew for each shape and number of sections."""
    from sortruns.queries import studies

    calls, ranks = [], studies.price_ranks
    monkeypatch.setattr(studies, "price_ranks", lambda *a: calls.append(1) or ranks(*a))
    monkeypatch.setattr(studies.ex, "time_sorts", lambda rows, labels, n, *a: [labels | dict.fromkeys(("m", "runs", "passes", "n"), rows.select("key").distinct().count()) | dict.fromkeys(("avg_run_len_rel", "run_generation_s", "total_s", "native_s", "records_per_s", "speedup"), 1.0) | {"method": ""}])
    found = QUERIES["time_by_sections"](spark, str(DATA / "sf0.001")).collect()
    lines = spark.read.parquet(str(DATA / "sf0.001/lineitem.parquet")).count()
    assert [r["sections"] for r in found] == [2, 10, 50, 200, 600] and {r["n"] for r in found} == {lines} and len(calls) == 1


def test_later_passes_take_files_as_wholes(spark, tmp_path):
    """Every pass shuffled all records and handed them over row by row."""
    rows = [(r, 0 if k % 9 == 0 else k * 7 + r, k * 8 + r) for r in range(8) for k in range(60)]
    spark.createDataFrame(rows, "run_id int, key long, arrival long").write.parquet(str(tmp_path / "runs"))
    first = merge.merge_level(spark.read.parquet(str(tmp_path / "runs")).orderBy("run_id", "key", "arrival"), 2, 3)
    merge.write_pass(first.coalesce(1), str(tmp_path / "pass"))  # a file with several slices
    want = merge.merge_level(spark.read.parquet(str(tmp_path / "pass")), 2, 3)
    got = merge.merge_level_files(spark, str(tmp_path / "pass"), 2)
    assert got.schema == want.schema and sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect()))
    assert got.where("__nth > 0").count() and "Exchange" not in got._jdf.queryExecution().executedPlan().toString()


def test_files_too_large_for_a_cell_are_read_by_rows(spark, tmp_path, monkeypatch):
    merge.write_pass(_level(spark, str(tmp_path / "level"), 4).coalesce(2), str(tmp_path / "pass"))
    want = sorted(map(tuple, merge.merge_level_files(spark, str(tmp_path / "pass"), 2).collect()))
    monkeypatch.setattr(merge, "WHOLE", 10)
    rows = merge.merge_level_files(spark, str(tmp_path / "pass"), 2)
    assert sorted(map(tuple, rows.collect())) == want and "Exchange" in rows._jdf.queryExecution().executedPlan().toString()


def test_runs_of_both_methods_are_generated_side_by_side(spark, tmp_path, monkeypatch):
    """A stream's runs come from one task, and the other cores waited for it."""
    meet, made = threading.Barrier(2), experiments.generate_runs
    monkeypatch.setattr(experiments, "generate_runs", lambda *a, **k: (meet.wait(60), made(*a, **k))[1])
    rows = spark.range(900).select(F.col("id").alias("arrival"), (F.col("id") * 7919 % 899).alias("key"))
    found = experiments.time_sorts(rows, {}, 900, [100, 200], str(tmp_path))
    assert [(r["m"], r["method"]) for r in found] == [(m, method) for m in (100, 200) for method in ("single_heap", "dual_heap")]


@pytest.mark.parametrize("seed", range(200))
def test_blocks_leave_as_records_from_one_heap(seed, monkeypatch):
    """Every record went through a heap by itself."""
    rng = random.Random(seed)
    keys = _input(rng, rng.choice([0, 1, 5, 40, 600]), rng.choice([3, 50, 10**6, 2**62]))
    memory, piece = rng.choice([2, 10, 24, 100]), rng.choice([1, 7, 1000])
    for name, value in (("LARGE", 2), ("BLOCK", rng.choice([1, 13, 300])), ("ROUNDS", rng.choice([1, 2, 16])), ("FEW", rng.choice([1, 8, 64]))):
        monkeypatch.setattr(numbers, name, value)
    made = numbers.single([np.array(keys[i : i + piece], np.int64) for i in range(0, len(keys), piece)], memory)
    got = [(i, code // 4, code % 4) for ids, codes in made for i, code in zip(ids.tolist(), codes.tolist(), strict=True)]
    assert got == [(row, run, segment) for run, segment, _, _, row in heaps.single_heap(iter(zip(keys, range(len(keys)), strict=True)), memory)]


def test_large_memories_go_by_blocks(monkeypatch):
    keys = np.random.default_rng(3).integers(0, 10**6, 9000)
    want = [(row, run) for run, _, _, _, row in heaps.single_heap(iter(zip(keys.tolist(), range(9000), strict=True)), 1000)]
    monkeypatch.setattr(numbers, "heapreplace", None)
    monkeypatch.setattr(numbers, "heappop", None)
    assert [(i, c // 4) for ids, codes in numbers.single(np.split(keys, 9), 1000) for i, c in zip(ids, codes, strict=True)] == want


def test_cells_of_one_input_read_one_stored_stream(spark, monkeypatch):
    """Every cell had its own copy of its stream shuffled and sorted: 90 copies of the table on disk."""
    lineitem, written, made = spark.read.parquet(str(DATA / "sf0.001/lineitem.parquet")), [], []
    write, runs = experiments.write_stream, experiments.generate_runs
    monkeypatch.setattr(experiments, "write_stream", lambda rows, folder: written.append(folder.rsplit("/", 1)[1]) or write(rows, folder))
    monkeypatch.setattr(experiments, "generate_runs", lambda *a, **k: made.append(runs(*a, **k)) or made[-1])
    cells = experiments.cells_of(100, ("both", "gap"), (0.02, 0.2), ("random", "mean"), inputs=("random", "reverse"), reps=2)
    found = experiments.observe(lineitem, 100, 10, cells).collect()
    assert sorted(written) == ["random-0", "random-1", "reverse-0", "reverse-1"]
    plan = made[0]._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan and "Sort" not in plan
    assert len(found) == len(cells) and {r["n"] for r in found} == {lineitem.count()}


def test_streams_are_read_in_order_of_arrival(spark, tmp_path):
    rows = spark.range(5000).select((F.col("id") * 7919 % 5003).alias("arrival"), (F.col("id") * 31 % 997).alias("key"))
    streams.write_stream(rows, str(tmp_path / "a b"))
    streams.write_stream(rows.select("arrival", (-F.col("key")).alias("key")), str(tmp_path / "c"))
    names, read = streams.stored_streams(spark, [str(tmp_path / x) for x in ("a b", "c", "a b")])
    assert names.rdd.getNumPartitions() == 3
    found = names.mapInArrow(read, "sorter_id int, arrival long, key long").collect()
    want = [r["key"] for r in rows.orderBy("arrival").collect()]
    for i, sign in enumerate((1, -1, 1)):
        assert [(r["arrival"], r["key"]) for r in found if r["sorter_id"] == i] == [(n, sign * k) for n, k in enumerate(want)]


def test_shuffled_files_go_with_their_write(spark, tmp_path):
    """They stayed until the driver collected its garbage."""
    local = spark._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager()
    shuffled = lambda: {f for f in local.getAllFiles().mkString(" ").split() if "shuffle_" in f}
    before = shuffled()
    with folders.shuffles_cleared(spark):
        spark.range(1000).repartition(4).write.parquet(str(tmp_path / "rows"))
    until = time.monotonic() + 20
    while shuffled() - before and time.monotonic() < until:
        time.sleep(0.1)
    assert not shuffled() - before
    assert spark.conf.get("spark.sql.classic.shuffleDependency.fileCleanup.enabled") == "false"


@pytest.mark.parametrize("seed", range(300))
def test_lengths_of_runs_by_every_rule_are_those_of_the_heaps(seed):
    rng = random.Random(seed)
    keys = _input(rng, rng.choice([0, 1, 2, 9, 40, 600]), rng.choice([1, 3, 50, 10**6, 2**60]))
    cfg = RunConfig(rng.choice([4, 10, 24, 100]), rng.choice(SETUPS), rng.choice([0, 0.02, 0.2, 0.5]), placement=PLACEMENTS[seed % 6], release=RELEASES[seed % 5])
    piece = rng.choice([1, 7, 1000])
    want = Counter(r[0] for r in heaps.dual_heap(iter(zip(keys, range(len(keys)), strict=True)), cfg, seed))
    got = list(numbers.lengths([np.array(keys[i : i + piece], np.int64) for i in range(0, len(keys), piece)], cfg, seed))
    assert got == [want[i] for i in range(len(want))]


@pytest.mark.parametrize("placement, release", [(p, r) for p in PLACEMENTS for r in RELEASES])
def test_no_rule_is_counted_record_by_record(monkeypatch, placement, release):
    """All pairs of rules but one made a record of each key and each released row."""
    monkeypatch.setattr(generate, "dual_heap", None)
    monkeypatch.setattr(numbers, "dual", None)
    keys = _input(random.Random(5), 5000, 10**6)
    batch = pa.RecordBatch.from_pydict({"sorter_id": pa.array([0] * 5000, pa.int32()), "arrival": range(5000), "key": keys})
    short = pa.schema([("sorter_id", pa.int32()), ("run_id", pa.int32()), ("n_records", pa.int64())])
    found = list(generate._counts(0, iter([batch]), RunConfig(100, placement=placement, release=release), "dual_heap", T.LongType(), None, short))
    assert sum(found[0]["n_records"].to_pylist()) == 5000


@pytest.mark.parametrize("name", ["heuristic_run_lengths", "heuristic_anova"])
def test_heuristics_take_no_record_by_itself(spark, name, monkeypatch):
    """The 180 cells went record by record through the general heaps."""
    asked, suits = [], numbers.suits_lengths
    cells = experiments.cells_of(1000, ("both",), (0.02,), PLACEMENTS, RELEASES, ("random", "mixed"), 3)
    monkeypatch.setattr(experiments, "observe", lambda lineitem, memory, sections, own: asked.extend(own) or spark.createDataFrame([(*c[0].values(), float(i % 7 + i % 5)) for i, c in enumerate(own)], "setup string, share double, placement string, release string, input string, rep int, avg_run_len_rel double"))
    assert QUERIES[name](spark, str(DATA / "sf0.001")).count() == (180 if name == "heuristic_run_lengths" else 8)
    assert [c[:3] for c in asked] == [c[:3] for c in cells] and all(suits(c[1], c[2]) for c in asked)
