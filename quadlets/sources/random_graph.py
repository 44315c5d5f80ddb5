"""A Python data source of generated graphs: spark.read.format("random_graph").option("kind", ...)."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

KINDS = ("gnp", "complete", "star", "ring", "bipartite")


class Rows(InputPartition):
    """The smaller ends of a partition's edges."""

    def __init__(self, lo: int, hi: int) -> None:
        super().__init__((lo, hi))
        self.lo, self.hi = lo, hi


class RandomGraphReader(DataSourceReader):
    def __init__(self, options: dict[str, str]) -> None:
        self.kind = options.get("kind", "gnp")
        if self.kind not in KINDS:
            raise ValueError(f"kind must be one of {KINDS}")
        self.n, self.p, self.seed, self.left = int(options.get("n", 100)), float(options.get("p", 0.1)), int(options.get("seed", 1)), int(options.get("left", 1))
        self.parts = int(options.get("partitions", 4))

    def partitions(self) -> list[InputPartition]:
        step = max(1, -(-self.n // self.parts))
        return [Rows(lo, min(lo + step, self.n)) for lo in range(0, self.n, step)]

    def read(self, partition: Rows) -> Iterator[pa.RecordBatch]:
        for a in range(partition.lo, partition.hi):
            above = np.arange(a + 1, self.n)
            if self.kind == "gnp":  # a generator per vertex, so partitions do not matter
                above = above[np.random.default_rng((self.seed, a)).random(len(above)) < self.p]
            elif self.kind == "star":
                above = above if a == 0 else above[:0]
            elif self.kind == "ring":
                above = np.array([a + 1] if a + 1 < self.n else [], np.int64) if a else np.unique([1, self.n - 1])[: self.n - 1]
            elif self.kind == "bipartite":
                above = np.arange(self.left, self.n) if a < self.left else above[:0]
            if len(above):
                yield pa.record_batch({"src": pa.array(np.full(len(above), a, np.int64)), "dst": pa.array(above.astype(np.int64))})


class RandomGraph(DataSource):
    @classmethod
    def name(cls) -> str:
        return "random_graph"

    def schema(self) -> str:
        return "src bigint, dst bigint"

    def reader(self, schema) -> RandomGraphReader:
        return RandomGraphReader(self.options)
