"""Merging runs: a tree with bounded fan-in, one shot, by concatenation, by key range, smallest first, and as a join.

Runs are dealt out by ranges of keys, where each of them is a sorted piece, and every task merges the pieces of its
slice in memory. What a merge costs depends on how many runs there are; nothing is sorted again.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.parquet as pq
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_schema

from ..sources.folders import kept, largest_file
from .generate import order_of, with_out_pos

#: Bytes of a file that a task takes as one cell.
WHOLE = 1 << 29


def plan_merge(runs: int, fan_in: int | None = 10) -> list[list[list[int]]]:
    """Levels of groups of consecutive runs; a group becomes one run of the next level."""
    if fan_in is not None and fan_in < 2:
        raise ValueError("a merge needs a fan-in of 2 at least")
    levels, left = [], runs
    while left > 1:
        f = fan_in or left
        levels.append([list(range(i, min(i + f, left))) for i in range(0, left, f)])
        left = len(levels[-1])
    return levels


def plan_smallest_first(lengths: list[int], fan_in: int) -> tuple[list[tuple[list[int], int]], int]:
    """Merges of always the shortest runs, as (inputs, output) ids, and the records they move.

    The first merge takes so few runs that all others are full, which makes the total the least possible.
    """
    heap = [(n, i) for i, n in enumerate(lengths)]
    heapq.heapify(heap)
    steps, moved, fresh = [], 0, len(lengths)
    take = (len(heap) - 2) % (fan_in - 1) + 2 if len(heap) > 1 else 0
    while len(heap) > 1:
        group = [heapq.heappop(heap) for _ in range(min(take, len(heap)))]
        total = sum(n for n, _ in group)
        steps.append(([i for _, i in group], fresh))
        heapq.heappush(heap, (total, fresh))
        moved, fresh, take = moved + total, fresh + 1, fan_in
    return steps, moved


def merge_cost(runs: int, fan_in: int | None, records: int) -> dict[str, int]:
    """Passes, records moved and run openings of a merge tree."""
    passes = opens = 0
    while runs > 1:
        f = fan_in or runs
        opens += runs
        runs, passes = -(-runs // f), passes + 1
    return {"passes": passes, "moved": records * passes, "opens": opens}


def _collected(batches: Iterator[pa.RecordBatch]) -> pa.Table | None:
    held = [b for b in batches if b.num_rows]
    return pa.Table.from_batches(held).combine_chunks() if held else None


def _emitted(table: pa.Table, extra: dict[str, pa.Array], schema: pa.Schema) -> Iterator[pa.RecordBatch]:
    for name, column in extra.items():
        table = table.append_column(name, column)
    yield from table.select(schema.names).cast(schema).to_batches(max_chunksize=10_000)


def _merge_groups(batches: Iterator[pa.RecordBatch], groups: list[str], nulls: str, into: pa.Schema, sliced: bool, ascending: bool = True) -> Iterator[pa.RecordBatch]:
    """Merge the sorted pieces of each group of a partition, whose records number `__nth` in order.

    Pieces of a run come one after the other, so a sort that looks for sorted pieces merges all of a group
    at once. Groups hold at most what their slice of the key range does.
    """
    table = _collected(batches)
    if table is None:
        return
    column = lambda c: pa.concat_arrays(table[c].chunks)
    number = [column(c).to_numpy() for c in groups]
    by = np.lexsort(number[::-1]) if number else np.arange(table.num_rows)
    new = np.zeros(len(by), bool)
    for x in number:
        new[1:] |= x[by][1:] != x[by][:-1]
    ends = [0, *np.flatnonzero(new).tolist(), len(by)]
    key, arrival = column("key"), column("arrival").to_numpy()
    order, nth = [], []
    for x, y in zip(ends, ends[1:], strict=False):
        at = by[x:y]
        order.append(at[order_of(key.take(pa.array(at)), arrival[at], nulls, ascending)])
        nth.append(np.arange(y - x))
    table = table.take(pa.array(np.concatenate(order)))
    extra = {"__nth": pa.array(np.concatenate(nth))}
    if sliced:
        extra["slice"] = pa.array(np.full(table.num_rows, TaskContext.get().partitionId(), np.int32))
    yield from _emitted(table, extra, into)


def merge_level(runs: DataFrame, fan_in: int, partitions: int | None = None, nulls: str = "first", ascending: bool = True) -> DataFrame:
    """One pass: runs r with equal r div fan_in become one, in each slice of the key range by itself.

    The first pass deals the runs out by ranges of (key, arrival) and names the slices; later ones send each
    slice to its own task, where a hash of its name would leave tasks idle. Records are moved once a pass and
    merged, not sorted: there is no sort in the plan.
    """
    rows = runs.withColumn("run_id", F.floor(F.col("run_id") / fan_in).cast("int"))
    n = partitions or int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    first = "slice" not in rows.columns
    key = {(True, "first"): F.asc_nulls_first, (True, "last"): F.asc_nulls_last, (False, "first"): F.desc_nulls_first, (False, "last"): F.desc_nulls_last}[ascending, nulls]("key")
    rows = rows.repartitionByRange(n, key, "arrival") if first else rows.drop("__nth").repartitionById(n, F.col("slice"))
    out = T.StructType([*rows.schema.fields, T.StructField("__nth", T.LongType()), *([T.StructField("slice", T.IntegerType())] if first else [])])
    into = to_arrow_schema(out)
    groups = ["run_id"] if first else ["slice", "run_id"]
    return rows.mapInArrow(lambda it: _merge_groups(it, groups, nulls, into, first, ascending), out)


def merge_level_files(spark: SparkSession, folder: str, fan_in: int, nulls: str = "first", ascending: bool = True) -> DataFrame:
    """A later pass over the files of the pass before, each of which holds all records of its slices.

    A file goes to a task as a whole, as its bytes, so nothing is shuffled and no row is passed on to be read. Files
    that are too large for one cell are read by rows.
    """
    rows = spark.read.parquet(folder)
    if largest_file(spark, folder) > WHOLE:
        return merge_level(rows, fan_in, None, nulls, ascending)
    out = T.StructType([*(f for f in rows.schema.fields if f.name != "__nth"), T.StructField("__nth", T.LongType())])
    into = to_arrow_schema(out)

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for content in b.column(0):
                table = pq.read_table(pa.BufferReader(content.as_buffer()), columns=[c for c in into.names if c != "__nth"])
                run = pa.array(table["run_id"].to_numpy() // fan_in)
                table = table.set_column(table.schema.get_field_index("run_id"), "run_id", run)
                yield from _merge_groups(iter(table.to_batches()), ["slice", "run_id"], nulls, into, False, ascending)

    files = spark.read.format("binaryFile").option("pathGlobFilter", "*.parquet").load(folder)
    return files.select("content").mapInArrow(task, out)


def write_pass(rows: DataFrame, folder: str) -> None:
    """A pass as a file for each task, without a dictionary of keys that hardly repeat."""
    rows.write.option("parquet.enable.dictionary", "false").option("maxRecordsPerFile", 0).parquet(folder)


def numbered(runs: DataFrame) -> DataFrame:
    """runs of all streams as (sorter 0, consecutive run ids)."""
    ids = runs.select("sorter_id", "run_id").distinct()
    order = Window.orderBy("sorter_id", "run_id")  # over the run directory only
    ids = ids.withColumn("number", (F.row_number().over(order) - 1).cast("int"))
    return runs.join(F.broadcast(ids) if _few(ids) else ids, ["sorter_id", "run_id"]).drop("sorter_id", "run_id").withColumns({"run_id": F.col("number"), "sorter_id": F.lit(0)}).drop("number")


def consecutive(runs: DataFrame) -> tuple[DataFrame, int]:
    """Records of the runs of all streams as (run_id, key, arrival) with consecutive run ids, and the number of runs.

    Generators number the runs of each stream from 0, so those of a stream follow the runs of the streams before it;
    only where numbers are missing does the run directory have to be joined. Where a record was in its first run, its
    segment and place there, no longer holds once runs are merged.
    """
    ids = runs.select("sorter_id", "run_id").distinct()
    streams = ids.groupBy("sorter_id").agg(F.count(F.lit(1)).alias("n"), F.min("run_id").alias("least"), F.max("run_id").alias("most")).orderBy("sorter_id").collect()
    count = sum(s["n"] for s in streams)
    if any(s["least"] != 0 or s["most"] != s["n"] - 1 for s in streams):
        return numbered(runs).select("run_id", "key", "arrival"), count
    if len(streams) > 1:
        starts = [(s["sorter_id"], sum(x["n"] for x in streams[:i])) for i, s in enumerate(streams)]
        names = runs.sparkSession.createDataFrame(starts, "sorter_id int, __start int")
        runs = runs.join(F.broadcast(names), "sorter_id").withColumn("run_id", F.col("run_id") + F.col("__start"))
    return runs.select("run_id", "key", "arrival"), count


def _few(ids: DataFrame, limit: int = 1_000_000) -> bool:
    return ids.limit(limit + 1).count() <= limit


def merge_tree(runs: DataFrame, fan_in: int | None = 10, distinct: bool = False, partitions: int | None = None, nulls: str = "first") -> tuple[DataFrame, int]:
    """All runs merged to one, level by level, and the number of passes.

    The runs and each level are written once to the session's shared folder. The result has the global position
    `pos`. A single run is only read, segment by segment. distinct keeps the first arrival of each key.
    """
    runs = kept(runs)
    count = runs.select("sorter_id", "run_id").distinct().count()
    if count <= 1 and not distinct:
        return with_out_pos(runs).withColumnRenamed("out_pos", "pos").withColumns({"sorter_id": F.lit(0), "run_id": F.lit(0)}), 0
    rows, passes = numbered(runs), 0
    while count > 1:
        f = fan_in or count
        rows = kept(merge_level(rows, f, partitions, nulls))
        count, passes = -(-count // f), passes + 1
    if distinct:
        return with_pos(unique(rows.drop("slice", "__nth"))), passes
    return positioned(rows), passes


def positioned(rows: DataFrame) -> DataFrame:
    """Merged slices with the global position: counts of slices give each its first one."""
    counts = rows.groupBy("slice").agg(F.count(F.lit(1)).alias("__n"))
    before = Window.orderBy("slice").rowsBetween(Window.unboundedPreceding, -1)  # over one row per slice
    counts = counts.select("slice", F.coalesce(F.sum("__n").over(before), F.lit(0)).alias("__start"))
    return rows.join(F.broadcast(counts), "slice").withColumn("pos", F.col("__start") + F.col("__nth")).drop("slice", "__nth", "__start")


def merge_by_plan(runs: DataFrame, steps: list[tuple[list[int], int]], partitions: int | None = None) -> DataFrame:
    """Merges as planned by plan_smallest_first over numbered(runs): each step moves the records of its inputs only.

    Steps of one depth run as one job; rows of runs that wait aren't touched.
    """
    if not steps:
        return merge_tree(runs, 2, partitions=partitions)[0]
    rows, depth = numbered(runs), {}
    for inputs, out in steps:
        depth[out] = 1 + max(depth.get(i, 0) for i in inputs)
    n = partitions or int(runs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    fields = rows.schema
    ranged = rows.repartitionByRange(n, "key", "arrival").withColumn("slice", F.spark_partition_id())
    rows = kept(ranged.withColumn("__nth", F.monotonically_increasing_id()))
    for level in range(1, max(depth.values(), default=0) + 1):
        target = {i: out for inputs, out in steps if depth[out] == level for i in inputs}
        names = runs.sparkSession.createDataFrame(list(target.items()), "run_id int, into int")
        joined = rows.join(F.broadcast(names), "run_id").withColumn("run_id", F.col("into")).drop("into", "__nth").select(*fields.names, "slice")
        schema = T.StructType([*joined.schema.fields, T.StructField("__nth", T.LongType())])
        into = to_arrow_schema(schema)
        done = joined.repartition(n, "slice").mapInArrow(lambda it, into=into: _merge_groups(it, ["slice", "run_id"], "first", into, False), schema)
        rows = kept(rows.join(F.broadcast(names), "run_id", "left_anti").select(done.columns).unionByName(done))
    return positioned(rows)


def unique(rows: DataFrame) -> DataFrame:
    """The first arrival of each key."""
    others = [c for c in rows.columns if c != "key"]
    first = F.min_by(F.struct(*others), "arrival").alias("first")
    return rows.groupBy("key").agg(first).select("key", "first.*")


def with_pos(rows: DataFrame, partitions: int | None = None) -> DataFrame:
    """Globally sorted rows with their position, without a window over all rows: ranges of keys are sorted
    apart, and the ranges' counts give each its first position."""
    n = partitions or int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    ranged = rows.repartitionByRange(n, "key", "arrival").sortWithinPartitions("key", "arrival")
    ranged = ranged.select("*", F.spark_partition_id().alias("__part"), (F.monotonically_increasing_id() % (1 << 33)).alias("__nth"))
    ranged = kept(ranged)
    counts = ranged.groupBy("__part").agg(F.count(F.lit(1)).alias("__n"))
    before = Window.orderBy("__part").rowsBetween(Window.unboundedPreceding, -1)  # over one row per range
    counts = counts.withColumn("__start", F.coalesce(F.sum("__n").over(before), F.lit(0)))
    return ranged.join(F.broadcast(counts), "__part").withColumn("pos", F.col("__start") + F.col("__nth")).drop("__part", "__nth", "__n", "__start")


def range_merge(runs: DataFrame, partitions: int | None = None, nulls: str = "first", ascending: bool = True) -> DataFrame:
    """Every task merges its range of keys of all runs: one exchange, whatever the number of runs, and no sort.

    A task holds one slice; choose so many partitions that a slice fits.
    """
    return positioned(kept(merge_level(runs.withColumn("run_id", F.lit(0)), 1, partitions, nulls, ascending))).drop("run_id")


def merge_join(left: DataFrame, right: DataFrame, partitions: int | None = None) -> DataFrame:
    """Inner join of runs on their keys by one merge: slices of both sides meet, each side's pieces are merged, and
    equal keys are paired. Columns of the sides other than key must differ; null keys pair with nothing.

    Neither side is sorted after its runs. The rows of one key meet in one task, as in any merge join.
    """
    n = partitions or int(left.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    fixed = {"sorter_id", "run_id", "segment", "seg_rank", "seg_pos", "key", "arrival"}
    a, b = ([c for c in d.columns if c not in fixed] for d in (left, right))
    both = left.select("key", "arrival", F.lit(0).alias("side"), *a).unionByName(right.select("key", "arrival", F.lit(1).alias("side"), *b), allowMissingColumns=True)
    both = both.where("key IS NOT NULL")
    out = T.StructType([both.schema["key"], *(left.schema[c] for c in a), *(right.schema[c] for c in b)])
    into = to_arrow_schema(out)

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = _collected(batches)
        if table is None:
            return
        side = table["side"].to_numpy()
        sides = []
        for k in (0, 1):
            t = table.filter(pa.array(side == k)).combine_chunks()
            key = pa.concat_arrays(t["key"].chunks) if t.num_rows else t["key"].combine_chunks()
            sides.append(t.take(pa.array(order_of(key, t["arrival"].to_numpy()))) if t.num_rows else t)
        x, y = sides
        if not x.num_rows or not y.num_rows:
            return
        code = pa.concat_arrays([*x["key"].chunks, *y["key"].chunks]).dictionary_encode()
        kx, ky = code.indices.to_numpy()[: x.num_rows], code.indices.to_numpy()[x.num_rows :]
        size = np.bincount(ky, minlength=len(code.dictionary))
        begin = np.full(len(code.dictionary), 0)
        first = np.flatnonzero(np.r_[True, ky[1:] != ky[:-1]])
        begin[ky[first]] = first  # equal keys are neighbours
        times = size[kx]
        i = np.repeat(np.arange(len(kx)), times)
        j = np.arange(len(i)) - np.repeat(np.cumsum(times) - times, times) + np.repeat(begin[kx], times)
        for s in range(0, len(i), 100_000):
            p, q = x.take(pa.array(i[s : s + 100_000])), y.take(pa.array(j[s : s + 100_000]))
            columns = {"key": p["key"], **{c: p[c] for c in a}, **{c: q[c] for c in b}}
            yield from pa.table(columns).cast(into).combine_chunks().to_batches()

    return both.repartitionByRange(n, "key").mapInArrow(task, out)


def directory_islands(runs: DataFrame) -> DataFrame:
    """Runs grouped to islands of overlapping key ranges, in key order, with the records before each."""
    d = runs.groupBy("sorter_id", "run_id").agg(F.min("key").alias("min_key"), F.max("key").alias("max_key"), F.count(F.lit(1)).alias("records"))
    w = Window.orderBy("min_key", "max_key", "sorter_id", "run_id")  # over the run directory only
    reach = F.max("max_key").over(w.rowsBetween(Window.unboundedPreceding, -1))
    d = d.withColumn("apart", F.when(reach.isNull() | (F.col("min_key") > reach), 1).otherwise(0))
    return d.withColumn("island", F.sum("apart").over(w.rowsBetween(Window.unboundedPreceding, 0)).cast("int")).drop("apart")


def concat_merge(runs: DataFrame, partitions: int | None = None) -> DataFrame:
    """Runs that overlap no other are appended without a comparison; the others are merged by ranges of keys, together.

    Islands of overlapping runs lie apart, so a record's position is its place among all merged records and the
    records of lone runs before its island, or the place in its own lone run after all records before it. Runs that
    only touch count as overlapping; with null keys among the records all runs are merged.
    """
    runs = kept(runs)
    if not runs.where("key IS NULL").isEmpty():
        return range_merge(runs, partitions).withColumn("run_id", F.lit(0)).select(*runs.columns, "pos")
    d = kept(directory_islands(runs)).withColumn("lone", F.count(F.lit(1)).over(Window.partitionBy("island")) == 1)
    before = Window.orderBy("island").rowsBetween(Window.unboundedPreceding, -1)  # over islands only
    sums = d.groupBy("island").agg(F.sum("records").alias("n"), F.sum(F.when(F.col("lone"), F.col("records")).otherwise(0)).alias("alone"))
    sums = sums.select("island", *(F.coalesce(F.sum(c).over(before), F.lit(0)).alias(f"{c}_before") for c in ("n", "alone")))
    place = kept(d.join(sums, "island").select("sorter_id", "run_id", "lone", "n_before", "alone_before"))
    rows = with_out_pos(runs).join(F.broadcast(place) if _few(place) else place, ["sorter_id", "run_id"])
    lone = rows.where("lone").withColumn("pos", F.col("n_before") + F.col("out_pos"))
    merged = range_merge(rows.where("NOT lone").withColumn("__run", F.col("run_id")), partitions)
    merged = merged.withColumns({"run_id": F.col("__run"), "pos": F.col("pos") + F.col("alone_before")})
    return lone.select(*runs.columns, "pos").unionByName(merged.select(*runs.columns, "pos"))
