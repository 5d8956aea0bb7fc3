"""Merging stored runs page by page, with read-ahead: memory for one page of each run and a few more.

A task merges one group of runs in one range of keys. It opens the files of the group, skips row groups outside its
range, and holds a page of each run; while it merges, a thread reads the page that will be missed first, which is the
next one of the run whose last page ends lowest. Executors read the files through pyarrow, so the folder
has to be one that `pyarrow.fs` opens by its URI.
"""

from __future__ import annotations

import re
from collections import deque
from collections.abc import Iterator
from concurrent.futures import Future, ThreadPoolExecutor
from urllib.parse import unquote

import numpy as np
import pyarrow as pa
import pyarrow.parquet as pq
from pyarrow.fs import FileSystem
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_schema

from ..sources.folders import scratch
from .generate import integers
from .merge import positioned

#: Records of a page.
PAGE = 10_000
#: Stored types whose statistics are numbers of the same order.
_COMPARED = ("INT32", "INT64", "FLOAT", "DOUBLE")


def _keys(page: pa.RecordBatch) -> np.ndarray:
    key = page.column("key")
    if key.null_count:
        raise ValueError("a merge by pages has no place for null keys")
    if pa.types.is_timestamp(key.type):
        key = key.cast(pa.timestamp("us", key.type.tz))
    return key.to_numpy() if pa.types.is_floating(key.type) else integers(key).to_numpy()


class PagedRuns:
    """Pages of sorted runs, up to `ahead` of them read before they are asked for.

    `forecast` counts the pages that were asked for when they had been read or were being read, `missed` the others.
    """

    def __init__(self, runs: list[Iterator[pa.RecordBatch]], ahead: int = 1):
        self.runs, self.ahead = runs, ahead
        self.coming: list[deque[Future]] = [deque() for _ in runs]
        self.last: list = [None] * len(runs)  # the last key that was read of each run; None at its end
        self.pool = ThreadPoolExecutor(1)
        self.forecast = self.missed = 0

    def _read(self, run: int) -> tuple[pa.RecordBatch, np.ndarray] | None:
        page = next((p for p in self.runs[run] if p.num_rows), None)
        return None if page is None else (page, _keys(page))

    def get(self, run: int) -> tuple[pa.RecordBatch, np.ndarray] | None:
        """The next page of a run with its keys, None at the end."""
        if self.coming[run]:
            self.forecast += 1
            got = self.coming[run].popleft().result()
        else:
            self.missed += 1
            got = self.pool.submit(self._read, run).result()
        self._seen(run, got)
        return got

    def _seen(self, run: int, got: tuple[pa.RecordBatch, np.ndarray] | None) -> None:
        if not self.coming[run]:
            self.last[run] = got[1][-1] if got else None

    def look_ahead(self) -> None:
        """Have the pages read that will be missed first."""
        while sum(map(len, self.coming)) < self.ahead:
            ends = []
            for run, pages in enumerate(self.coming):
                if pages and not pages[-1].done():
                    return  # its end isn't known yet
                got = pages[-1].result() if pages else None
                end = got[1][-1] if got else None if pages else self.last[run]
                if end is not None:
                    ends.append((end, run))
            if not ends:
                return
            run = min(ends)[1]
            self.coming[run].append(self.pool.submit(self._read, run))

    def close(self) -> None:
        self.pool.shutdown(cancel_futures=True)


def merge_pages(pages: PagedRuns) -> Iterator[pa.RecordBatch]:
    """Records of sorted runs by key; equal keys by run, and as they stand in it.

    Whatever no later page can precede is merged at once: the run whose page ends lowest gives all of it,
    the others what is under that end.
    """
    try:
        held = [pages.get(run) for run in range(len(pages.runs))]
        while live := [run for run, page in enumerate(held) if page]:
            pages.look_ahead()
            end, lowest = min((held[run][1][-1], run) for run in live)
            parts, keys = [], []
            for run in live:
                page, key = held[run]
                n = int(np.searchsorted(key, end, "right" if run <= lowest else "left"))
                if n:
                    parts.append(page.slice(0, n))
                    keys.append(key[:n])
                    held[run] = (page.slice(n), key[n:]) if n < len(key) else pages.get(run)
            table = pa.Table.from_batches(parts)
            if len(parts) > 1:  # sorted pieces, which the stable sort merges
                table = table.take(pa.array(np.argsort(np.concatenate(keys), kind="stable")))
            yield from table.combine_chunks().to_batches(max_chunksize=PAGE)
    finally:
        pages.close()


def _run_pages(files: list[str], columns: list[str], low: float | None, high: float | None, page: int) -> Iterator[pa.RecordBatch]:
    """Pages of a run with low <= key < high, its files in order. Row groups outside aren't read."""
    for uri in files:
        system, path = FileSystem.from_uri(uri)
        with system.open_input_file(path) as source:
            file = pq.ParquetFile(source)
            at = file.schema_arrow.get_field_index("key")
            kind = file.schema_arrow.field(at).type
            plain = not pa.types.is_decimal(kind) and not (pa.types.is_timestamp(kind) and kind.unit != "us")
            groups = []
            for g in range(file.num_row_groups):
                c = file.metadata.row_group(g).column(at)
                s = c.statistics if c.physical_type in _COMPARED and plain else None
                if s is None or not s.has_min_max or not (low is not None and s.max_raw < low or high is not None and s.min_raw >= high):
                    groups.append(g)
            for b in file.iter_batches(page, row_groups=groups, columns=columns):
                b = b.select(columns)
                key = _keys(b)
                x = 0 if low is None else int(np.searchsorted(key, low))
                y = len(key) if high is None else int(np.searchsorted(key, high))
                if y > x:
                    yield b.slice(x, y - x)


def _rising(uri: str) -> tuple:
    """Files of a run in order: by segment, then as their writer numbered them."""
    segment = re.search(r"/seg_rank=(\d+)/", uri)
    return int(segment[1]) if segment else 0, uri.rsplit("/", 1)[1]


def stored_runs(spark: SparkSession, path: str) -> list[list[str]]:
    """The files of each run that write_runs has written, in rising order of its records."""
    return _by_run(spark.read.parquet(path).inputFiles())


def _by_run(uris: list[str]) -> list[list[str]]:
    found: dict[tuple[int, int], list[str]] = {}
    for uri in map(unquote, uris):
        sorter, run = re.search(r"/sorter_id=(-?\d+)/run_id=(\d+)/", uri).groups()
        found.setdefault((int(sorter), int(run)), []).append(uri)
    return [sorted(files, key=_rising) for _, files in sorted(found.items())]


def ranges_of(cuts: list, n: int) -> list[tuple]:
    """Up to n ranges of about as many records each, from keys that cut the records evenly."""
    few = cuts if n > len(cuts) else sorted({cuts[i * (len(cuts) + 1) // n - 1] for i in range(1, n)})
    return list(zip([None, *few], [*few, None], strict=True))


def merge_files(spark: SparkSession, path: str, fan_in: int = 10, ahead: int = 2, ranges: int | None = None, page: int = PAGE) -> tuple[DataFrame, int]:
    """Runs of write_runs merged to one, with the position `pos`, and the number of passes over all records.

    A task of a pass merges up to fan_in runs within a range of keys; ranges hold about as many records each, but
    all records of one key are in one. A pass of many groups has fewer ranges, so that there are as many tasks as ranges
    at least and files stay long. No pass shuffles: tasks read the files of the pass before and write
    their own. Keys have to be numbers, dates or timestamps and not null; files that keep timestamps in 96 bits have
    no statistics of them, so every range reads these whole. A single run takes one pass.
    """
    if fan_in < 2:
        raise ValueError("a merge needs a fan-in of 2 at least")
    rows = spark.read.parquet(path)
    columns = [c for c in rows.columns if c not in ("sorter_id", "run_id", "seg_rank", "segment", "seg_pos", "out_pos")]
    schema = rows.select(columns).schema
    out = T.StructType([*schema.fields, T.StructField("slice", T.IntegerType()), T.StructField("__nth", T.LongType())])
    into = to_arrow_schema(out)
    n = ranges or int(spark.conf.get("spark.sql.shuffle.partitions"))
    kind = schema["key"].dataType
    number = F.unix_date("key") if isinstance(kind, T.DateType) else F.unix_micros(F.col("key").cast("timestamp")) if isinstance(kind, (T.TimestampType, T.TimestampNTZType)) else F.col("key")
    cuts = rows.agg(F.percentile_approx(number, [i / n for i in range(1, n)], 10_000).alias("c")).first()["c"] if n > 1 else []
    cuts = sorted(set(cuts or []))
    runs, passes = _by_run(rows.inputFiles()), 0

    def merged(tasks: list[tuple[int, list[list[str]]]], bounds: list[tuple]) -> DataFrame:
        def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for i in (i for b in batches for i in b.column(0).to_pylist()):
                part, group = tasks[i]
                at = 0
                for b in merge_pages(PagedRuns([_run_pages(files, columns, *bounds[part], page) for files in group], ahead)):
                    extra = [pa.array(np.full(b.num_rows, part, np.int32)), pa.array(np.arange(at, at + b.num_rows))]
                    at += b.num_rows
                    yield from pa.table([*b.columns, *extra], names=into.names).cast(into).combine_chunks().to_batches()

        return spark.range(len(tasks), numPartitions=len(tasks)).mapInArrow(work, out)

    while True:
        groups = [runs[i : i + fan_in] for i in range(0, len(runs), fan_in)]
        bounds = ranges_of(cuts, n if len(groups) < 2 else -(-n // len(groups)))
        tasks = [(part, group) for group in groups for part in range(len(bounds))]
        if not tasks:
            return spark.createDataFrame([], schema).withColumn("pos", F.lit(0).cast("long")), 0
        with scratch(spark, keep=True) as folder:
            merged(tasks, bounds).write.parquet(f"{folder}/pass")
        passes += 1
        done = spark.read.schema(out).parquet(f"{folder}/pass")
        if len(groups) == 1:
            return positioned(done), passes
        runs = [[] for _ in groups]
        for uri in sorted(map(unquote, done.inputFiles()), key=lambda u: u.rsplit("/", 1)[1]):
            runs[int(re.search(r"/part-(\d+)-", uri)[1]) // len(bounds)].append(uri)
