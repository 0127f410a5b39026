"""Generated graphs as a data source: ``spark.read.format("frontier_graph")``.

Options: kind (uniform, grid8, grid16), n, d, seed, partitions. Each partition
makes its own range of sources; uniform edges equal those of ``generators``."""

from __future__ import annotations

import hashlib

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from frontier.sources.generators import OFFSETS_8, OFFSETS_16


class SourceRange(InputPartition):
    def __init__(self, low: int, high: int):
        self.low, self.high = low, high


class GraphReader(DataSourceReader):
    def __init__(self, options: dict[str, str]):
        self.kind = options.get("kind", "uniform")
        self.n, self.d, self.seed = int(options.get("n", 1000)), int(options.get("d", 8)), int(options.get("seed", 42))
        self.parts = int(options.get("partitions", 4))
        if self.kind not in ("uniform", "grid8", "grid16"):
            raise ValueError(f"no such kind of graph: {self.kind}")

    def partitions(self) -> list[InputPartition]:
        step = -(-self.n // self.parts)
        return [SourceRange(a, min(self.n, a + step)) for a in range(0, self.n, step)]

    def read(self, part: SourceRange):
        if self.kind == "uniform":
            for u in range(part.low, part.high):
                for i in range(self.d):
                    yield 0, u, int(hashlib.md5(f"{self.seed}|{u}|{i}".encode()).hexdigest()[:12], 16) % self.n
            return
        side = int(self.n**0.5)
        for u in range(part.low, min(part.high, side * side)):
            r, c = divmod(u, side)
            for x, y in OFFSETS_8 if self.kind == "grid8" else OFFSETS_16:
                if 0 <= r + x < side and 0 <= c + y < side:
                    yield 0, u, (r + x) * side + c + y


class GraphSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "frontier_graph"

    def schema(self) -> str:
        return "graph_id long, src long, dst long"

    def reader(self, schema) -> GraphReader:
        return GraphReader(self.options)


def register(spark: SparkSession) -> None:
    spark.dataSource.register(GraphSource)
