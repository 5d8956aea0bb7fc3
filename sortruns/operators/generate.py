"""Run generation over DataFrames: many independent streams, each with bounded memory.

A stream (`sorter_id`) is read in order of `arrival` by one task; parallelism is over streams. The
plan is exchange by stream, local sort, and one Arrow operator; filters and projections belong below.
"""

from __future__ import annotations

import itertools
import math
import sys
from collections import Counter
from collections.abc import Callable, Iterator
from operator import itemgetter

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_schema

from ..config import METHODS, SEGMENTS, RunConfig
from ..functions.keys import MOST, distance_key
from . import numbers
from .arrays import generator
from .heaps import UP, Edge, Falling, dual_heap, record_bytes, single_heap, single_heap_by_weight

#: Records in an Arrow batch of output.
OUT = 10_000


def _stream_seed(cfg: RunConfig, sorter: int) -> int:
    return cfg.seed * 1_000_003 + sorter


#: Floats in order: the least, infinities, NaN after all numbers, and room for nulls at both ends.
_NAN, _INF = sys.float_info.max, math.nextafter(sys.float_info.max, 0)


def _nulls(cfg: RunConfig, kind: T.DataType):
    """What a null key is in the wanted order, falling or not."""
    sign = -1 if cfg.nulls == "first" else 1
    if isinstance(kind, (T.FloatType, T.DoubleType)):
        return sign * math.inf
    return sign * MOST if isinstance(kind, T.NumericType) else Edge(sign)


def _ordered(key, cfg: RunConfig, kind: T.DataType):
    """A key as the heaps order it: falling keys reversed, nulls at their end, NaN after all numbers."""
    if key is None:
        return _nulls(cfg, kind)
    if isinstance(kind, T.NumericType):
        if isinstance(key, float) and not -_INF < key < _INF:
            key = _NAN if key != key else math.copysign(_INF, key)
        return key if cfg.ascending else -key
    if isinstance(key, dict):
        key = tuple(key.values())
    return key if cfg.ascending else Falling(key)


def _by_record(sorter: int, batches: Iterator[pa.RecordBatch], cfg: RunConfig, method: str, kind: T.DataType, schema: pa.Schema) -> Iterator[pa.RecordBatch]:
    rows = itertools.chain.from_iterable(zip(*(c.to_pylist() for c in b.columns), strict=True) for b in batches)
    plain = cfg.ascending and isinstance(kind, T.IntegralType)
    stream = ((r[2] if plain and r[2] is not None else _ordered(r[2], cfg, kind), r) for r in rows)
    weigh = (lambda row: record_bytes(row[1:])) if cfg.memory_unit == "bytes" else None
    if method == "dual_heap":
        made = dual_heap(stream, cfg, _stream_seed(cfg, sorter), weigh=weigh)
    else:
        made = single_heap_by_weight(stream, cfg.memory, weigh) if weigh else single_heap(stream, cfg.memory)
    while out := [(sorter, run, SEGMENTS[segment], segment, position, row[2], row[1], *row[3:]) for run, segment, position, _, row in itertools.islice(made, OUT)]:
        yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*out, strict=True), schema, strict=True)], schema=schema)


def integers(key: pa.Array) -> pa.Array:
    return (key.cast(pa.int32()) if pa.types.is_date32(key.type) else key).cast(pa.int64())


def numeric(key: pa.Array, cfg: RunConfig) -> np.ndarray:
    """Keys as integers or floats whose order is the wanted one."""
    sign = 1 if cfg.ascending else -1
    if pa.types.is_floating(key.type):
        k = key.to_numpy(zero_copy_only=False).astype(float)
        k = sign * np.where(np.isnan(k), _NAN, np.where(np.isinf(k), np.copysign(_INF, k), k))
    else:
        k = sign * pc.fill_null(integers(key), 0).to_numpy()
    if key.null_count:
        k[pc.is_null(key).to_numpy(zero_copy_only=False)] = _nulls(cfg, T.DoubleType() if k.dtype == float else T.LongType())
    return k


def _released(rows: pa.Table, sorter: int, run: np.ndarray, segment: np.ndarray, position: np.ndarray, schema: pa.Schema) -> Iterator[pa.RecordBatch]:
    """Rows of one stream, as they leave, with where they belong."""
    fixed = [np.full(len(run), sorter, np.int32), run.astype(np.int32), pa.array(SEGMENTS).take(pa.array(segment)), segment.astype(np.int8), position.astype(np.int64)]
    columns = [*(pa.array(x) for x in fixed), *(rows[c] for c in (2, 1, *range(3, rows.num_columns)))]
    yield from pa.table(columns, schema=schema).combine_chunks().to_batches(max_chunksize=OUT)


def _numbers(pieces: Iterator[np.ndarray], sorter: int, cfg: RunConfig, method: str) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Serials and codes of the released records."""
    made = numbers.single(pieces, cfg.memory) if method == "single_heap" else numbers.dual(pieces, cfg, _stream_seed(cfg, sorter))
    for ids, codes in made:
        yield np.array(ids, np.int64), np.array(codes, np.int64)


def _by_number(sorter: int, batches: Iterator[pa.RecordBatch], cfg: RunConfig, method: str, schema: pa.Schema) -> Iterator[pa.RecordBatch]:
    """Rows that the generator holds stay in one table; what leaves is taken from it by serials."""
    fresh, held, serials, count = [], None, np.empty(0, np.int64), 0
    places: dict[int, int] = {}  # records so far of the segments of the last run

    def pieces() -> Iterator[np.ndarray]:
        for b in batches:
            fresh.append(b)
            yield numeric(b[2], cfg)

    for ids, codes in _numbers(pieces(), sorter, cfg, method):
        new = sum(b.num_rows for b in fresh)
        serials = np.concatenate([serials, np.arange(count, count + new)])
        held = pa.Table.from_batches([*(held.to_batches() if held else []), *fresh]).combine_chunks()
        count += new
        fresh.clear()
        at = np.searchsorted(serials, ids)
        rows = held.take(pa.array(at))
        stay = np.ones(len(serials), bool)
        stay[at] = False
        serials, held = serials[stay], held.take(pa.array(np.flatnonzero(stay)))
        order = np.argsort(codes, kind="stable")
        found, begin, n = np.unique(codes[order], return_index=True, return_counts=True)
        before = np.array([places.get(c, 0) for c in found.tolist()])
        position = np.empty(len(codes), np.int64)
        position[order] = np.arange(len(codes)) + np.repeat(before - begin, n)
        last = int(codes[-1]) // 4
        places = {c: k for c, k in [*places.items(), *zip(found.tolist(), (before + n).tolist(), strict=True)] if c // 4 == last}
        yield from _released(rows, sorter, codes // 4, codes % 4, position, schema)


def _by_batch(sorter: int, batches: Iterator[pa.RecordBatch], cfg: RunConfig, method: str, schema: pa.Schema) -> Iterator[pa.RecordBatch]:
    """Rows that the generator holds stay in one table, which is rebuilt when most of it has left."""
    made = generator(method, cfg, _stream_seed(cfg, sorter))
    table, serials, count, left = None, np.empty(0, np.int64), 0, 0

    def rows(pieces) -> Iterator[pa.RecordBatch]:
        """Pieces are small, so rows of many are taken at once."""
        nonlocal left
        held, n = [], 0
        for piece in pieces:
            held.append(piece)
            n += len(piece[4])
            if n >= OUT:
                yield from taken(held)
                held, n = [], 0
        if held:
            yield from taken(held)

    def taken(pieces: list[tuple]) -> Iterator[pa.RecordBatch]:
        nonlocal left
        run, segment, begin, _, ids = zip(*pieces, strict=True)
        size = np.array(list(map(len, ids)))
        left += int(size.sum())
        within = np.arange(size.sum()) - np.repeat(np.cumsum(size) - size, size)
        got = table.take(pa.array(np.searchsorted(serials, np.concatenate(ids))))
        yield from _released(got, sorter, np.repeat(run, size), np.repeat(segment, size), np.repeat(begin, size) + within, schema)

    for b in batches:
        new = np.arange(count, count + b.num_rows)
        count += b.num_rows
        part = pa.Table.from_batches([b])
        table = part if table is None else pa.concat_tables([table, part])
        serials = np.concatenate([serials, new])
        yield from rows(made.feed(numeric(b[2], cfg), new))
        if left > len(serials) // 2:
            serials, old = np.sort(made.live()), serials
            table, left = table.take(pa.array(np.searchsorted(old, serials))).combine_chunks(), 0
    yield from rows(made.finish())


def order_of(key: pa.Array, arrival: np.ndarray, nulls: str = "first", ascending: bool = True) -> np.ndarray:
    """The order of keys, ties by arrival. Sorted pieces in a row are merged, not sorted anew: the sort looks for
    them, so k pieces of n records cost n log k."""
    if key.null_count and key.null_count < len(key):
        none = pc.is_null(key).to_numpy(zero_copy_only=False)
        ends = [np.flatnonzero(none)[np.argsort(arrival[none], kind="stable")], np.flatnonzero(~none)[order_of(key.drop_null(), arrival[~none], nulls, ascending)]]
        return np.concatenate(ends if nulls == "first" else ends[::-1])
    if key.null_count:
        return np.argsort(arrival, kind="stable")
    if pa.types.is_integer(key.type) or pa.types.is_temporal(key.type) or pa.types.is_floating(key.type):
        k = key.to_numpy(zero_copy_only=False) if pa.types.is_floating(key.type) else integers(key).to_numpy()
        if not ascending:
            k = -np.where(np.isnan(k), _NAN, k) if k.dtype.kind == "f" else ~k
        order = np.argsort(k, kind="stable")
        k, a = k[order], arrival[order]
        tied = np.r_[False, k[1:] == k[:-1]]
        if (tied[1:] & (a[1:] < a[:-1])).any():
            group = np.cumsum(~tied)
            some = np.flatnonzero(tied | np.r_[tied[1:], False])
            order[some] = order[some][np.lexsort((a[some], group[some]))]
        return order
    keys = [tuple(k.values()) if isinstance(k, dict) else k for k in key.to_pylist()]
    keys = keys if ascending else list(map(Falling, keys))
    return np.array(sorted(range(len(keys)), key=list(zip(keys, arrival.tolist(), strict=True)).__getitem__), np.int64)


def _as_run(b: pa.RecordBatch, run, position, schema: pa.Schema) -> pa.RecordBatch:
    n = b.num_rows
    fixed = [pa.array(np.broadcast_to(run, n).astype(np.int32)), pa.array([SEGMENTS[UP]] * n, pa.string()), pa.array(np.full(n, UP, np.int8)), pa.array(np.asarray(position, np.int64))]
    return pa.RecordBatch.from_arrays([b[0], *fixed, b[2], b[1], *b.columns[3:]], schema=schema)


def _chunks(batches: Iterator[pa.RecordBatch], cfg: RunConfig, schema: pa.Schema) -> Iterator[pa.RecordBatch]:
    """Load, sort, store: every run is one memory load, by arrival, which has to count from 0 in each stream.

    With memory in bytes a load takes records as long as they fit, whatever their arrival.
    """

    def finish(held: list[pa.RecordBatch], run: int) -> pa.RecordBatch:
        b = pa.Table.from_batches(held).combine_chunks().to_batches()[0]
        b = b.take(pa.array(order_of(b[2], b[1].to_numpy(), cfg.nulls)))
        return _as_run(b, run, np.arange(b.num_rows), schema)

    held, last, load, used = [], 0, 0, 0
    for b in batches:
        run = b[1].to_numpy() // cfg.memory
        if cfg.memory_unit == "bytes":
            run = np.empty(b.num_rows, np.int64)
            for i, n in enumerate(_sizes(b).tolist()):
                load, used = (load, used + n) if used + n <= cfg.memory or not used else (load + 1, n)
                run[i] = load
        ends = [0, *(np.flatnonzero(run[1:] != run[:-1]) + 1).tolist(), b.num_rows]
        for x, y in zip(ends, ends[1:], strict=False):
            if held and run[x] != last:
                yield finish(held, last)
                held = []
            last = int(run[x])
            held.append(b.slice(x, y - x))
    if held:
        yield finish(held, last)


def _sizes(b: pa.RecordBatch) -> np.ndarray:
    """Bytes of the data of each row but its stream, as record_bytes has them."""
    total = np.zeros(b.num_rows, np.int64)
    for c in b.columns[1:]:
        if pa.types.is_string(c.type) or pa.types.is_binary(c.type) or pa.types.is_large_string(c.type) or pa.types.is_large_binary(c.type):
            total += pc.fill_null(pc.binary_length(c), 0).to_numpy(zero_copy_only=False).astype(np.int64)
        elif pa.types.is_nested(c.type):
            total += np.array([record_bytes(x) for x in c.to_pylist()], np.int64)
        else:
            total += 8 * pc.is_valid(c).to_numpy(zero_copy_only=False).astype(np.int64)
    return total


def _natural(batches: Iterator[pa.RecordBatch], schema: pa.Schema) -> Iterator[pa.RecordBatch]:
    """Maximal rising pieces of the stream as it arrives; only the last key and position are held. Nulls are
    before all keys."""
    last, run, position = None, 0, -1
    for b in batches:
        key = b[2]
        before = pa.concat_arrays([key.slice(0, 1) if last is None else last, key.slice(0, len(key) - 1)])
        falls = _falls(before, key)
        if last is None:
            falls[0] = False
        runs = run + np.cumsum(falls)
        at = np.arange(len(key))
        begin = np.maximum.accumulate(np.where(falls, at, -1))
        places = np.where(begin < 0, position + 1 + at, at - begin)
        yield _as_run(b, runs, places, schema)
        last, run, position = key.slice(len(key) - 1, 1), int(runs[-1]), int(places[-1])


def _falls(before: pa.Array, key: pa.Array) -> np.ndarray:
    if pa.types.is_struct(key.type):
        x, y = before.to_pylist(), key.to_pylist()
        return np.array([a is not None and (b is None or tuple(a.values()) > tuple(b.values())) for a, b in zip(x, y, strict=True)], bool)
    down = pc.fill_null(pc.greater(before, key), False).to_numpy(zero_copy_only=False).copy()
    return down | (pc.is_null(key).to_numpy(zero_copy_only=False) & ~pc.is_null(before).to_numpy(zero_copy_only=False))


def _streams(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, Iterator[pa.RecordBatch]]]:
    """The rows of each stream, batch by batch; a stream has to be used up before the next."""

    def pieces() -> Iterator[tuple[int, pa.RecordBatch]]:
        for b in batches:
            sorter = b[0].to_numpy()
            ends = [0, *(np.flatnonzero(sorter[1:] != sorter[:-1]) + 1).tolist(), b.num_rows]
            yield from ((int(sorter[x]), b.slice(x, y - x)) for x, y in zip(ends, ends[1:], strict=False) if y > x)

    for sorter, own in itertools.groupby(pieces(), key=lambda p: p[0]):
        yield sorter, (b for _, b in own)


def _one_stream(sorter: int, own: Iterator[pa.RecordBatch], c: RunConfig, m: str, kind: T.DataType, schema: pa.Schema) -> Iterator[pa.RecordBatch]:
    if m == "chunk_sort":
        yield from _chunks(own, c, schema)
    elif m == "natural":
        yield from _natural(own, schema)
    elif c.release_batch > 1:
        yield from _by_batch(sorter, own, c, m, schema)
    elif isinstance(kind, T.IntegralType) and numbers.suits(c, m):
        yield from _by_number(sorter, own, c, m, schema)
    else:
        yield from _by_record(sorter, own, c, m, kind, schema)


def _task(batches: Iterator[pa.RecordBatch], cfg: RunConfig, method: str, kind: T.DataType, schema: pa.Schema, configs: dict[int, tuple[RunConfig, str]] | None, counts: pa.Schema | None = None) -> Iterator[pa.RecordBatch]:
    for sorter, own in _streams(batches):
        c, m = configs[sorter] if configs else (cfg, method)
        yield from _counts(sorter, own, c, m, kind, schema, counts) if counts else _one_stream(sorter, own, c, m, kind, schema)


def _counts(sorter: int, batches: Iterator[pa.RecordBatch], cfg: RunConfig, method: str, kind: T.DataType, full: pa.Schema, schema: pa.Schema) -> Iterator[pa.RecordBatch]:
    """Runs of one stream with their numbers of records, by the same generators; no row is made."""
    if isinstance(kind, T.IntegralType) and numbers.suits_lengths(cfg, method):
        tally = dict(enumerate(numbers.lengths((numeric(b[2], cfg) for b in batches), cfg, _stream_seed(cfg, sorter))))
    elif isinstance(kind, T.IntegralType) and numbers.suits(cfg, method):
        tally = Counter()
        for _, codes in _numbers((numeric(b[2], cfg) for b in batches), sorter, cfg, method):
            tally.update(dict(zip(*(x.tolist() for x in np.unique(codes // 4, return_counts=True)), strict=True)))
    elif method in ("single_heap", "dual_heap") and cfg.release_batch == 1 and cfg.memory_unit != "bytes":
        keys = itertools.chain.from_iterable(b[2].to_pylist() for b in batches)
        plain = cfg.ascending and isinstance(kind, T.IntegralType)
        stream = ((k if plain and k is not None else _ordered(k, cfg, kind), None) for k in keys)
        made = dual_heap(stream, cfg, _stream_seed(cfg, sorter)) if method == "dual_heap" else single_heap(stream, cfg.memory)
        tally = Counter(map(itemgetter(0), made))
    else:
        tally = Counter()
        for b in _one_stream(sorter, batches, cfg, method, kind, full):
            tally.update(dict(zip(*(x.tolist() for x in np.unique(b["run_id"].to_numpy(), return_counts=True)), strict=True)))
    columns = [np.full(len(tally), sorter, np.int32), np.fromiter(tally.keys(), np.int32), np.fromiter(tally.values(), np.int64)]
    yield pa.RecordBatch.from_arrays([pa.array(c) for c in columns], schema=schema)


def generate_runs(df: DataFrame, cfg: RunConfig, method: str = "dual_heap", payload: list[str] | None = None, configs: dict[int, tuple[RunConfig, str]] | None = None, presplit: bool = False, counts: bool = False, read: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]] | None = None) -> DataFrame:
    """Runs of df (key, arrival, and sorter_id unless there is one stream).

    presplit says that each partition of df already holds whole streams in order of arrival, as a scan
    of ordered files or `scaled` does; then nothing is exchanged or sorted. configs may give each
    stream its own configuration and method. Output: sorter_id, run_id, segment, seg_rank, seg_pos, key,
    arrival and payload. Null keys come first or last as the configuration says, NaN after all numbers. With
    release_batch over 1 keys have to be numbers, dates or timestamps. With counts only sorter_id, run_id and
    n_records of each run leave the task. With read, df has one row for each stream, and read makes the batches of
    the stream's records from it in the task, in order of arrival; then nothing is exchanged or sorted either.
    """
    if method not in METHODS:
        raise ValueError(f"{method!r} is none of {METHODS}")
    payload = payload or []
    if "sorter_id" not in df.columns:
        df = df.withColumn("sorter_id", F.lit(0))
    df = df.select(F.col("sorter_id").cast("int").alias("sorter_id"), F.col("arrival").cast("long").alias("arrival"), "key", *payload)
    kind = df.schema["key"].dataType
    used = [(cfg, method)] if configs is None else list(configs.values())
    for c, m in used:
        if c.release == "min_distance" and m == "dual_heap":
            distance_key(df, "key")
        if m in ("chunk_sort", "natural") and not c.ascending:
            raise ValueError(f"{m} makes rising runs only; give it the negated key")
        if c.release_batch > 1 and not isinstance(kind, (T.IntegralType, T.FloatType, T.DoubleType, T.DateType, T.TimestampType, T.TimestampNTZType)):
            raise TypeError("batches are released by arrays of numbers; text keys need release_batch 1")
        if c.memory_unit == "bytes" and c.release_batch > 1 and m in ("single_heap", "dual_heap"):
            raise ValueError("batches are released by arrays of numbers, whose memory is in records")
        if c.release_batch > 1 and m == "dual_heap" and not c.separation:
            raise ValueError("separation can't be left out where batches are released")
    n = df.sparkSession.conf.get("spark.sql.shuffle.partitions")
    if not presplit and read is None:
        df = df.repartition(int(n), "sorter_id").sortWithinPartitions("sorter_id", "arrival")
    fields = [T.StructField("sorter_id", T.IntegerType()), T.StructField("run_id", T.IntegerType()), T.StructField("segment", T.StringType()), T.StructField("seg_rank", T.ByteType()), T.StructField("seg_pos", T.LongType())]
    fields += [df.schema["key"], df.schema["arrival"], *(df.schema[c] for c in payload)]
    out = T.StructType(fields)
    arrow = to_arrow_schema(out)
    if counts:
        short = T.StructType([*fields[:2], T.StructField("n_records", T.LongType())])
        few = to_arrow_schema(short)
        return df.mapInArrow(lambda it: _task(read(it) if read else it, cfg, method, kind, arrow, configs, few), short)
    return df.mapInArrow(lambda it: _task(read(it) if read else it, cfg, method, kind, arrow, configs), out)


def with_out_pos(runs: DataFrame) -> DataFrame:
    """runs with the position of each record in its run: segments in order, the falling ones reversed."""
    run, segment = ["sorter_id", "run_id"], ["sorter_id", "run_id", "segment"]
    sizes = runs.groupBy(*segment, "seg_rank").agg(F.count(F.lit(1)).alias("seg_size"))
    before = Window.partitionBy(*run).orderBy("seg_rank").rowsBetween(Window.unboundedPreceding, -1)
    sizes = sizes.withColumn("seg_start", F.coalesce(F.sum("seg_size").over(before), F.lit(0))).drop("seg_rank")
    at = F.when(F.col("segment").isin("low", "in_up"), F.col("seg_size") - 1 - F.col("seg_pos")).otherwise(F.col("seg_pos"))
    return runs.join(sizes, segment).withColumn("out_pos", F.col("seg_start") + at).drop("seg_size", "seg_start")


def exact_sort(df: DataFrame, *keys: str) -> DataFrame:
    """Spark's own global sort: the ground truth."""
    return df.orderBy(*keys)
