"""spark.read.format("synthgraph"): generated edges, read in parallel ranges."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class _Range(InputPartition):
    def __init__(self, lo: int, hi: int):
        self.lo, self.hi = lo, hi


class _Reader(DataSourceReader):
    def __init__(self, kind: str, n: int, slices: int):
        self.kind, self.n, self.slices = kind, n, slices

    def partitions(self) -> list[InputPartition]:
        step = -(-self.n // self.slices)
        return [_Range(lo, min(lo + step, self.n)) for lo in range(0, self.n, max(step, 1))]

    def read(self, partition: InputPartition) -> Iterator[tuple]:
        for i in range(max(partition.lo, 1), partition.hi):
            to = {"path": i - 1, "star": 0, "tree": (i - 1) // 2, "cycle": i - 1}[self.kind]
            yield (f"v{to}", f"v{i}")
        if self.kind == "cycle" and partition.hi == self.n and self.n > 2:
            yield (f"v{self.n - 1}", "v0")


class SynthGraph(DataSource):
    """Options: kind (path, star, tree, cycle), n, slices."""

    @classmethod
    def name(cls) -> str:
        return "synthgraph"

    def schema(self) -> str:
        return "src_label string, dst_label string"

    def reader(self, schema) -> DataSourceReader:
        return _Reader(self.options.get("kind", "path"), int(self.options.get("n", "10")), int(self.options.get("slices", "4")))


def register(spark: SparkSession) -> None:
    spark.dataSource.register(SynthGraph)
