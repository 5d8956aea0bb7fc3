"""Run storage: segments as files that read rising, a run directory, and the accounting of fixed-size files."""

from __future__ import annotations

import itertools
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import from_arrow_schema

from ..config import FALLING
from ..sources.folders import stored
from .generate import with_out_pos

#: Pages of a file and bytes of a page of the evaluated setting.
PAGES, PAGE_BYTES = 1000, 40_960


def write_runs(runs: DataFrame, path: str) -> None:
    """Parquet by stream, run and segment; rows of a segment are written in rising order. Runs are made once."""
    rows = with_out_pos(stored(runs)) if "out_pos" not in runs.columns else runs
    rows = rows.repartition("sorter_id", "run_id").sortWithinPartitions("sorter_id", "run_id", "seg_rank", "out_pos")
    rows.write.partitionBy("sorter_id", "run_id", "seg_rank").parquet(path)


def read_run(spark: SparkSession, path: str, sorter: int, run: int) -> DataFrame:
    """One run, rising: its segments in order. Other runs' files aren't opened."""
    return spark.read.parquet(path).where((F.col("sorter_id") == sorter) & (F.col("run_id") == run)).orderBy("seg_rank", "out_pos")


def _header(n: Column, page_records: int, pages: int) -> dict[str, Column]:
    """Of a segment filled backwards into files of `pages` pages, the first page being the header.

    All files but the last are full and start at page 2, position 1; the last one starts after the slots
    that stayed empty.
    """
    capacity = (pages - 1) * page_records
    files = F.ceil(n / capacity).cast("long")
    unused = files * capacity - n
    return {"n_files": files, "n_pages": F.lit(pages).cast("long"), "offset_page": (2 + F.floor(unused / page_records)).cast("long"), "offset_pos": (1 + unused % page_records).cast("long"), "unused": unused}


def run_directory(runs: DataFrame, page_records: int = PAGE_BYTES // 4, pages: int = PAGES) -> DataFrame:
    """Per segment: files, pages, where the data begin, records, least and greatest key."""
    d = runs.groupBy("sorter_id", "run_id", "segment").agg(F.count(F.lit(1)).alias("n_records"), F.min("key").alias("min_key"), F.max("key").alias("max_key"))
    h = _header(F.col("n_records"), page_records, pages)
    falling = F.col("segment").isin(*FALLING)
    d = d.withColumn("n_files", h["n_files"]).withColumn("n_pages", h["n_pages"])
    return d.withColumn("offset_page", F.when(falling, h["offset_page"]).otherwise(2).cast("long")).withColumn("offset_pos", F.when(falling, h["offset_pos"]).otherwise(1).cast("long"))


def storage_waste(directory: DataFrame, page_records: int, pages: int) -> DataFrame:
    """Slots that stay empty in backward files, per stream."""
    capacity = (pages - 1) * page_records
    own = F.when(F.col("segment").isin(*FALLING), F.col("n_files") * capacity - F.col("n_records")).otherwise(0)
    return directory.groupBy("sorter_id").agg(F.sum(own).cast("long").alias("unused_slots"), F.sum("n_files").cast("long").alias("files"))


def backward_pages(runs: DataFrame, page_records: int, pages: int) -> DataFrame:
    """Where each record of a falling segment lands: file, page and position, and its place when read.

    Files fill from their last page to the second; reading goes from the last file to the first, forwards.
    """
    capacity = (pages - 1) * page_records
    rows = runs.where(F.col("segment").isin(*FALLING))
    slot = F.col("seg_pos") % capacity
    rows = rows.withColumn("file", F.floor(F.col("seg_pos") / capacity).cast("long"))
    rows = rows.withColumn("page", (pages - F.floor(slot / page_records)).cast("long"))
    rows = rows.withColumn("page_pos", (page_records - slot % page_records).cast("long"))
    w = Window.partitionBy("sorter_id", "run_id", "segment").orderBy(F.desc("file"), "page", "page_pos")
    return rows.withColumn("read_pos", (F.row_number().over(w) - 1).cast("long"))


#: A slot of a page, and a header: files of the segment, pages of a file, page and position where the data begin.
_SLOT, _HEADER = np.dtype([("key", "<i8"), ("arrival", "<i8")]), np.dtype("<i8")
_SEGMENT = ["sorter_id", "run_id", "segment"]
_FIXED = [("sorter_id", pa.int32()), ("run_id", pa.int32()), ("segment", pa.string()), ("file", pa.int64())]
_FILES = pa.schema([*_FIXED, ("n_records", pa.int64()), ("content", pa.binary())])
_READ = pa.schema([*_FIXED, ("read_pos", pa.int64()), ("key", pa.int64()), ("arrival", pa.int64())])


class _BackwardFile:
    """The file that a falling segment is being released to, filled from its last slot to its first."""

    def __init__(self, page_records: int, pages: int, n_files: int):
        self.page_records, self.pages, self.n_files, self.number = page_records, pages, n_files, -1
        self._begin()

    def _begin(self) -> None:
        self.slots = np.zeros(self.pages * self.page_records, _SLOT)  # the first page is the header
        self.free, self.number = len(self.slots), self.number + 1

    def add(self, key: np.ndarray, arrival: np.ndarray) -> Iterator[tuple[int, int, bytes]]:
        """Files that fill up."""
        at = 0
        while at < len(key):
            if self.free == self.page_records:
                yield self.done()
                self._begin()
            n = min(self.free - self.page_records, len(key) - at)
            part = self.slots[self.free - n : self.free]
            part["key"], part["arrival"] = key[at : at + n][::-1], arrival[at : at + n][::-1]
            self.free, at = self.free - n, at + n

    def done(self) -> tuple[int, int, bytes]:
        """Number, records and content."""
        head = [self.n_files, self.pages, 1 + self.free // self.page_records, 1 + self.free % self.page_records]
        content = np.array(head, _HEADER).tobytes()
        return self.number, len(self.slots) - self.free, content + self.slots.tobytes()[len(content) :]


def _by_segment(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[tuple, Iterator[pa.RecordBatch]]]:
    """Neighbouring rows of one segment, batch by batch."""

    def pieces() -> Iterator[tuple[tuple, pa.RecordBatch]]:
        for b in batches:
            at = 0
            for segment, own in itertools.groupby(zip(*(b[c].to_pylist() for c in _SEGMENT), strict=True)):
                n = sum(1 for _ in own)
                yield segment, b.slice(at, n)
                at += n

    for segment, own in itertools.groupby(pieces(), key=lambda p: p[0]):
        yield segment, (b for _, b in own)


def backward_files(runs: DataFrame, page_records: int = PAGE_BYTES // _SLOT.itemsize, pages: int = PAGES) -> DataFrame:
    """The falling segments as files of `pages` pages filled from the end: a row for each, numbered as they were begun.

    Keys are whole numbers, a null key is an error. A task holds one file. Any sink can keep the rows.
    """
    if page_records < 2 or pages < 2:
        raise ValueError("a file needs a page for its header, of two records at least, and one for data")
    key = F.when(F.col("key").isNull(), F.raise_error(F.lit("a file of fixed slots has no null keys"))).otherwise(F.col("key")).cast("long")
    rows = runs.where(F.col("segment").isin(*FALLING)).select(*_SEGMENT, "seg_pos", key.alias("key"), F.col("arrival").cast("long").alias("arrival"))
    files = rows.groupBy(*_SEGMENT).agg(F.ceil(F.count(F.lit(1)) / ((pages - 1) * page_records)).cast("long").alias("n_files"))

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for segment, own in _by_segment(batches):
            file = None
            for b in own:
                file = file or _BackwardFile(page_records, pages, b["n_files"][0].as_py())
                for full in file.add(b["key"].to_numpy(), b["arrival"].to_numpy()):
                    yield pa.RecordBatch.from_pylist([dict(zip(_FILES.names, (*segment, *full), strict=True))], _FILES)
            yield pa.RecordBatch.from_pylist([dict(zip(_FILES.names, (*segment, *file.done()), strict=True))], _FILES)

    # dealt after the join, so that nothing divides a segment again
    return rows.join(files, _SEGMENT).repartition(*_SEGMENT).sortWithinPartitions(*_SEGMENT, "seg_pos").mapInArrow(task, from_arrow_schema(_FILES))


def read_backward_files(files: DataFrame, page_records: int = PAGE_BYTES // _SLOT.itemsize) -> DataFrame:
    """Records of backward_files with their rising place in the segment: the last file comes first, and each is
    read forwards from where its header says that the data begin."""
    after = Window.partitionBy(*_SEGMENT).orderBy(F.desc("file")).rowsBetween(Window.unboundedPreceding, -1)
    starts = files.select(*_SEGMENT, "file", F.coalesce(F.sum("n_records").over(after), F.lit(0)).alias("start"))

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for i in range(b.num_rows):
                *name, start, content = (c[i].as_py() for c in b.columns)
                _, _, page, place = np.frombuffer(content, _HEADER, 4).tolist()
                slots = np.frombuffer(content, _SLOT)[(page - 1) * page_records + place - 1 :]
                n = len(slots)
                columns = [[x] * n for x in name] + [np.arange(start, start + n), slots["key"], slots["arrival"]]
                yield from pa.table([pa.array(c, f.type) for c, f in zip(columns, _READ, strict=True)], schema=_READ).to_batches()

    return files.join(starts, [*_SEGMENT, "file"]).select(*_SEGMENT, "file", "start", "content").mapInArrow(task, from_arrow_schema(_READ))


def choose_pages(run_length: float, page_records: int, most: int = PAGES, waste: float = 0.1) -> int:
    """Pages per file so that the expected waste, half a file per falling segment, stays under a share of
    the run, within 2 and `most`."""
    return max(2, min(most, int(2 * waste * run_length / page_records / 2) + 1))
