"""Folders that the driver and all executors see, for rows that are read more than once."""

from __future__ import annotations

import atexit
import re
import tempfile
from collections.abc import Iterator
from contextlib import contextmanager
from uuid import uuid4

from pyspark.sql import DataFrame, SparkSession


@contextmanager
def scratch(spark: SparkSession, keep: bool = False) -> Iterator[str]:
    """A folder below the session's checkpoint folder, or a temporary one where driver and executors are one
    process. It is deleted at the end; for a returned DataFrame it is kept until the driver exits."""
    base = spark.sparkContext.getCheckpointDir() or spark.conf.get("spark.checkpoint.dir", None)
    if base is None:
        if not re.fullmatch(r"local(\[.*\])?", spark.sparkContext.master):
            raise RuntimeError("spark.checkpoint.dir has to name a folder that all executors share")
        base = tempfile.gettempdir()
    folder = f"{base.rstrip('/')}/sortruns-{uuid4().hex}"
    path = spark._jvm.org.apache.hadoop.fs.Path(folder)
    files = path.getFileSystem(spark._jsc.hadoopConfiguration())
    files.mkdirs(path)
    if keep:
        atexit.register(_delete, files, path)
    try:
        yield folder
    finally:
        if not keep:
            files.delete(path, True)


def _delete(files, path) -> None:
    try:
        files.delete(path, True)
    except Exception:  # noqa: BLE001  the session has ended, and its folder is its owner's to clear
        return


def largest_file(spark: SparkSession, folder: str) -> int:
    """Bytes of the largest file in a folder."""
    path = spark._jvm.org.apache.hadoop.fs.Path(folder)
    files = path.getFileSystem(spark._jsc.hadoopConfiguration()).listStatus(path)
    return max((f.getLen() for f in files), default=0)


def kept(rows: DataFrame) -> DataFrame:
    """rows, made once: a reliable checkpoint where a folder for it is set, else files of the same kind of folder."""
    spark = rows.sparkSession
    if spark.sparkContext.getCheckpointDir():
        return rows.checkpoint()
    with scratch(spark, keep=True) as folder:
        rows.write.parquet(f"{folder}/rows")
    return spark.read.schema(rows.schema).parquet(f"{folder}/rows")


def stored(rows: DataFrame) -> DataFrame:
    """rows, made once and kept as Parquet in the same kind of folder, also where there is one for checkpoints."""
    spark = rows.sparkSession
    with scratch(spark, keep=True) as folder:
        rows.write.parquet(f"{folder}/rows")
    return spark.read.schema(rows.schema).parquet(f"{folder}/rows")


@contextmanager
def shuffles_cleared(spark: SparkSession) -> Iterator[None]:
    """What is shuffled for a write or another action goes when that ends, not when the driver collects its garbage."""
    name = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
    before = spark.conf.get(name, None)
    spark.conf.set(name, "true")
    try:
        yield
    finally:
        spark.conf.set(name, before) if before is not None else spark.conf.unset(name)
