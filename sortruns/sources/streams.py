"""Streams that are read more than once, kept as files in order of arrival.

A stream is sorted once by ranges of arrivals and written as its keys alone; each reader is a task that goes through the
files, a batch at a time, so no copy of the stream is shuffled or sorted. Executors read the files through pyarrow, so
the folder has to be one that `pyarrow.fs` opens by its URI.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.parquet as pq
from pyarrow.fs import FileSystem
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Records that a reader takes at once, and bytes of a row group.
BATCH, GROUP = 10_000, 8 << 20
KINDS = pa.schema([("sorter_id", pa.int32()), ("arrival", pa.int64()), ("key", pa.int64())])


def write_stream(rows: DataFrame, folder: str) -> None:
    """Whole-number keys of one stream (arrival, key) in order of arrival; equal arrivals by key."""
    n = int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    keys = rows.select("arrival", "key").repartitionByRange(n, "arrival").sortWithinPartitions("arrival", "key").select("key")
    keys.write.options(**{"compression": "zstd", "parquet.block.size": GROUP, "parquet.enable.dictionary#key": "false"}).parquet(folder)


def _batches(uris: list[str]) -> Iterator[pa.Array]:
    for uri in uris:
        system, path = FileSystem.from_uri(uri)
        with system.open_input_file(path) as source:
            for batch in pq.ParquetFile(source).iter_batches(BATCH, columns=["key"]):
                yield batch.column(0)


def stored_streams(spark: SparkSession, folders: list[str]) -> tuple[DataFrame, Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]]:
    """For generate_runs: a row (sorter_id, arrival, key) for each folder in a partition of its own, and what reads the
    stream of the folder in its place; arrivals count from 0."""
    files = {f: sorted(spark.read.parquet(f).inputFiles(), key=lambda u: u.rsplit("/", 1)[1]) for f in sorted(set(folders))}

    def read(names: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for i in (i for b in names for i in b.column(0).to_pylist()):
            n = 0
            for key in _batches(files[folders[i]]):
                yield pa.RecordBatch.from_arrays([pa.repeat(pa.scalar(i, pa.int32()), len(key)), pa.array(np.arange(n, n + len(key))), key], schema=KINDS)
                n += len(key)

    rows = spark.range(0, len(folders), 1, max(1, len(folders)))
    return rows.select(F.col("id").cast("int").alias("sorter_id"), F.lit(0).cast("long").alias("arrival"), F.lit(0).cast("long").alias("key")), read
