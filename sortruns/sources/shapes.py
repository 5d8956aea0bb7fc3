"""A data source of input shapes: `spark.read.format("sort_shape")`, a partition per stream."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class StreamPartition(InputPartition):
    def __init__(self, sorter: int, size: int):
        self.sorter, self.size = sorter, size


def key_of(shape: str, a: int, n: int, sections: int) -> int:
    """Key of the record that arrives a-th of n."""
    if shape == "sorted":
        return a
    if shape == "reverse":
        return n - 1 - a
    if shape == "mixed":
        return a // 2 if a % 2 == 0 else n - 1 - a // 2
    if shape == "alternating":
        s, q = divmod(a * sections, n)
        return q if s % 2 == 0 else n - 1 - q
    raise ValueError(f"unknown shape {shape!r}")


class ShapeReader(DataSourceReader):
    def __init__(self, options: dict):
        self.shape = options.get("shape", "sorted")
        self.records, self.streams = int(options.get("records", 1000)), int(options.get("streams", 1))
        self.sections = int(options.get("sections", 50))
        key_of(self.shape, 0, 1, 1)

    def partitions(self) -> list[StreamPartition]:
        size = -(-self.records // self.streams)
        return [StreamPartition(i, max(0, min(size, self.records - i * size))) for i in range(self.streams)]

    def read(self, partition: StreamPartition) -> Iterator[tuple]:
        for a in range(partition.size):
            yield partition.sorter, a, key_of(self.shape, a, partition.size, self.sections)


class ShapeSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "sort_shape"

    def schema(self) -> str:
        return "sorter_id int, arrival long, key long"

    def reader(self, schema) -> ShapeReader:
        return ShapeReader(self.options)
