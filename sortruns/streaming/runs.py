"""Continuous run generation: records leave in runs before the input has ended.

Each stream keeps a run generator of bounded size as its state. A micro-batch is taken in order of arrival; a row
with a null key ends its stream and empties the heap. An idle stream can be closed by a timeout as well.
"""

from __future__ import annotations

import pickle
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..config import SEGMENTS, RunConfig
from ..operators.arrays import generator
from ..operators.merge import merge_level

_OUT = "sorter_id int, run_id int, segment string, seg_rank byte, seg_pos long, key long, arrival long"
_STATE = "held binary"


def stream_runs(rows: DataFrame, cfg: RunConfig, method: str = "dual_heap", idle: str | None = None) -> DataFrame:
    """Runs of a streaming DataFrame (sorter_id, arrival, key), released as soon as the memory is full.

    A record that comes too late for its run, because the keys beside it have left, opens the next one. The state
    of a stream is its generator: two heaps, buffers and bounds as arrays of at most `memory` records.
    """
    if cfg.memory_unit != "records":
        raise ValueError("streaming generators have their memory in records")

    def step(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        made = pickle.loads(state.get[0]) if state.exists else generator(method, cfg, cfg.seed * 1_000_003 + int(key[0]))
        pieces, end = [], state.hasTimedOut
        if not end:
            frame = pd.concat(list(frames)).sort_values("arrival")
            known = frame["key"].notna().to_numpy()
            end = not known.all()
            pieces += made.feed(frame["key"].to_numpy()[known].astype(np.int64), frame["arrival"].to_numpy()[known].astype(np.int64))
        if end:
            pieces += made.finish()
            if state.exists:
                state.remove()
        else:
            state.update((pickle.dumps(made),))
            if idle:
                state.setTimeoutDuration(idle)
        columns = [np.concatenate([np.empty(0, np.int64), *c]) for c in zip(*((np.full(len(k), run), np.full(len(k), rank), np.arange(at, at + len(k)), k, ids) for run, rank, at, k, ids in pieces), strict=True)] or [np.empty(0, np.int64)] * 5
        run, rank, at, keys, ids = columns
        yield pd.DataFrame({"sorter_id": np.full(len(run), key[0], np.int32), "run_id": run.astype(np.int32), "segment": np.array(SEGMENTS)[rank.astype(int)], "seg_rank": rank.astype(np.int8), "seg_pos": at.astype(np.int64), "key": keys.astype(np.int64), "arrival": ids.astype(np.int64)})

    timeout = GroupStateTimeout.ProcessingTimeTimeout if idle else GroupStateTimeout.NoTimeout
    return rows.groupBy("sorter_id").applyInPandasWithState(step, _OUT, _STATE, "append", timeout)


class RunMerger:
    """foreachBatch sink that keeps runs in levels, as a log-structured merge does.

    Every micro-batch adds one sorted run of level 0; once a level has fan_in runs, they become one run of the
    next. Paths are folders of Parquet, so a lost executor costs nothing but a repeated read.
    """

    def __init__(self, folder: str, fan_in: int = 4):
        self.folder, self.fan_in = folder, fan_in
        self.levels: list[list[str]] = [[]]
        self.made = 0

    def _write(self, rows: DataFrame, level: int) -> None:
        path = f"{self.folder}/l{level}-{self.made}"
        self.made += 1
        rows.write.mode("overwrite").parquet(path)
        while len(self.levels) <= level:
            self.levels.append([])
        self.levels[level].append(path)

    def __call__(self, batch: DataFrame, number: int) -> None:
        if batch.isEmpty():
            return
        self._write(batch.sortWithinPartitions("key", "arrival"), 0)
        level = 0
        while len(self.levels[level]) >= self.fan_in:
            paths = self.levels[level]
            rows = batch.sparkSession.read.parquet(*paths).withColumns({"sorter_id": F.lit(0), "run_id": F.lit(0)})
            self.levels[level] = []
            self._write(merge_level(rows, 1).select(*batch.columns), level + 1)
            level += 1

    def rows(self, spark: SparkSession) -> DataFrame:
        return spark.read.parquet(*[p for level in self.levels for p in level])

    def runs(self, spark: SparkSession) -> DataFrame:
        """The rows with the number of their run."""
        out = None
        for k, p in enumerate(p for level in self.levels for p in level):
            own = spark.read.parquet(p).withColumns({"sorter_id": F.lit(0), "run_id": F.lit(k)})
            out = own if out is None else out.unionByName(own)
        return out


def staged(spark: SparkSession, rows: DataFrame, folder: str, pieces: int, order: str) -> DataFrame:
    """rows as a file stream of `pieces` micro-batches in rising `order`, for tests and replays."""
    n = max(rows.count(), 1)
    for k in range(pieces):
        lo, hi = k * n // pieces, (k + 1) * n // pieces
        part = rows.where((F.col(order) >= lo) & ((F.col(order) < hi) if k < pieces - 1 else F.lit(True)))
        part.coalesce(1).write.mode("append").parquet(f"{folder}/in")
    return spark.readStream.schema(rows.schema).option("maxFilesPerTrigger", 1).parquet(f"{folder}/in")
