"""Merging by pages with read-ahead."""

from __future__ import annotations

import random

import pyarrow as pa
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from sortruns.config import RunConfig, named
from sortruns.operators import kway
from sortruns.operators.generate import generate_runs
from sortruns.operators.runstore import write_runs


def paged(keys: list[int], run: int, size: int):
    rows = sorted(keys)
    for i in range(0, len(rows), size):
        part = rows[i : i + size]
        yield pa.RecordBatch.from_pydict({"key": pa.array(part, pa.int64()), "run": [run] * len(part), "place": list(range(i, i + len(part)))})


@settings(max_examples=150, deadline=None)
@given(runs=st.lists(st.lists(st.integers(-5, 20), max_size=40), max_size=6), size=st.integers(1, 7), ahead=st.integers(0, 5))
def test_pages_merge_by_key_run_and_place(runs, size, ahead):
    pages = kway.PagedRuns([paged(keys, i, size) for i, keys in enumerate(runs)], ahead)
    got = [(r["key"], r["run"], r["place"]) for b in kway.merge_pages(pages) for r in b.to_pylist()]
    assert got == sorted((k, i, p) for i, keys in enumerate(runs) for p, k in enumerate(sorted(keys)))


def test_the_page_that_is_missed_first_is_foreseen():
    rng = random.Random(3)
    pages = kway.PagedRuns([paged([rng.randrange(10**6) for _ in range(1000)], i, 10) for i in range(8)], 1)
    assert sum(b.num_rows for b in kway.merge_pages(pages)) == 8000
    assert pages.missed <= 8 + 8  # the first page of each run, and its end
    assert pages.forecast >= 8 * 99


def test_no_more_pages_are_held_than_runs_and_those_ahead():
    read = given_out = most = 0

    def counted(run):
        nonlocal read, most
        for b in paged(range(run, 2000, 4), run, 25):
            read += b.num_rows
            most = max(most, read - given_out)
            yield b

    for b in kway.merge_pages(kway.PagedRuns([counted(i) for i in range(4)], 2)):
        given_out += b.num_rows
    assert given_out == 2000 and most <= (4 + 2) * 25 + 4 * 25  # and what a step hands on


@pytest.mark.parametrize(("fan_in", "passes"), [(3, 3), (100, 1)])
def test_stored_runs_merge_in_passes(spark, tmp_path, fan_in, passes):
    rng = random.Random(1)
    rows = spark.createDataFrame([(i % 2, i // 2, rng.randrange(700), f"p{i}") for i in range(4000)], "sorter_id int, arrival long, key long, note string")
    runs = generate_runs(rows, RunConfig(100), "chunk_sort", payload=["note"]).where("run_id < 5")
    write_runs(runs, f"{tmp_path}/runs")
    got, n = kway.merge_files(spark, f"{tmp_path}/runs", fan_in, ranges=3, page=16)
    assert n == passes and got.columns == ["key", "arrival", "note", "pos"]
    got = [tuple(r) for r in got.select("pos", "key", "note").orderBy("pos").collect()]
    assert [r[0] for r in got] == list(range(1000)) and [r[1] for r in got] == sorted(r[1] for r in got)
    assert sorted(r[1:] for r in got) == sorted(tuple(r) for r in runs.select("key", "note").collect())


def test_kinds_of_keys(spark, tmp_path):
    base = spark.range(500).select(F.col("id").alias("arrival"), (F.hash("id") % 300).alias("key"))
    for i, kind in enumerate(("int", "double", "date", "timestamp")):
        key = {"date": F.date_add(F.lit("2000-01-01").cast("date"), F.col("key")), "timestamp": F.timestamp_seconds(F.col("key"))}.get(kind, F.col("key").cast(kind))
        write_runs(generate_runs(base.withColumn("key", key), named("cfg3", 50)), f"{tmp_path}/{i}")
        got = [r["key"] for r in kway.merge_files(spark, f"{tmp_path}/{i}", 4, ranges=3)[0].orderBy("pos").collect()]
        assert len(got) == 500 and got == sorted(got)


@pytest.mark.parametrize("stored", ["INT96", "TIMESTAMP_MICROS", "TIMESTAMP_MILLIS"])
def test_ranges_of_timestamps_share_the_records(spark, tmp_path, stored):
    before = spark.conf.get("spark.sql.parquet.outputTimestampType")
    spark.conf.set("spark.sql.parquet.outputTimestampType", stored)
    try:
        rows = spark.range(900).select(F.col("id").alias("arrival"), F.timestamp_seconds(F.col("id") * 7 % 900 - 300).alias("key"))
        write_runs(generate_runs(rows, named("cfg3", 50)), f"{tmp_path}/runs")
    finally:
        spark.conf.set("spark.sql.parquet.outputTimestampType", before)
    got = kway.merge_files(spark, f"{tmp_path}/runs", 100, ranges=3, page=40)[0]
    assert [r["s"] for r in got.select(F.unix_seconds("key").alias("s")).orderBy("pos").collect()] == list(range(-300, 600))


def test_null_keys_are_an_error(spark, tmp_path):
    rows = spark.createDataFrame([(0, None), (1, 5)], "arrival long, key long")
    write_runs(generate_runs(rows, RunConfig(10)), f"{tmp_path}/runs")
    with pytest.raises(Exception, match="null keys"):
        kway.merge_files(spark, f"{tmp_path}/runs")


def test_passes_of_many_groups_have_few_ranges(spark, tmp_path, monkeypatch):
    """Every group was divided into all ranges, each with its own task and file."""
    tasks, ranged = [], kway.ranges_of
    monkeypatch.setattr(kway, "ranges_of", lambda *a: tasks.append(ranged(*a)) or tasks[-1])
    rows = spark.range(3000).select(F.col("id").alias("arrival"), (F.col("id") * 7919 % 3001).alias("key"))
    write_runs(generate_runs(rows, RunConfig(100), "chunk_sort"), f"{tmp_path}/runs")
    got, passes = kway.merge_files(spark, f"{tmp_path}/runs", 3, ranges=6, page=50)
    assert passes == 4 and [len(t) for t in tasks] == [1, 2, 3, 6]
    found = got.select("pos", "key").orderBy("pos").collect()
    assert [r["pos"] for r in found] == list(range(3000)) and [r["key"] for r in found] == sorted(i * 7919 % 3001 for i in range(3000))


def test_stored_runs_are_made_once(spark, tmp_path):
    made = spark.sparkContext.accumulator(0)

    def counted(batches):
        for b in batches:
            made.add(b.num_rows)
            yield b

    runs = generate_runs(spark.range(500).select(F.col("id").alias("arrival"), F.col("id").alias("key")), RunConfig(50))
    write_runs(runs.mapInArrow(counted, runs.schema), f"{tmp_path}/runs")
    assert made.value == 500
