"""`spark.read.format("edgegen")`: synthetic edges from a Python data source, one input partition for each range of rows.

Options: kind (uniform or path), n (vertices), m (edges, uniform only), parts.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from ..schema import KIND_SPAN
from .synth import FIRST, PRIME, SECOND, SHIFT, STRIDE, THIRD


def scramble(x: np.ndarray, seed: int) -> np.ndarray:
    """The generators' hash, in NumPy."""
    h = ((x % PRIME) * FIRST + seed * STRIDE) % PRIME
    h = ((h ^ (h >> 13)) * SECOND + SHIFT) % PRIME
    return ((h ^ (h >> 11)) * THIRD + seed) % PRIME


class EdgeReader(DataSourceReader):
    def __init__(self, options: dict):
        self.kind, self.n = options.get("kind", "uniform"), int(options.get("n", 1024))
        self.m = int(options.get("m", 16 * self.n)) if self.kind == "uniform" else max(0, self.n - 1)
        self.parts = int(options.get("parts", 8))
        if self.kind not in ("uniform", "path"):
            raise ValueError(f"unknown kind {self.kind}")

    def partitions(self) -> list[InputPartition]:
        return [InputPartition((i * self.m // self.parts, (i + 1) * self.m // self.parts)) for i in range(self.parts)]

    def read(self, partition: InputPartition) -> Iterator[pa.RecordBatch]:
        first, last = partition.value
        for at in range(first, last, 100_000):
            i = np.arange(at, min(last, at + 100_000), dtype=np.int64)
            src, dst = (scramble(i, 1) % self.n, scramble(i, 2) % self.n) if self.kind == "uniform" else (i, i + 1)
            yield pa.RecordBatch.from_arrays([pa.array(src * KIND_SPAN), pa.array(dst * KIND_SPAN), pa.array(np.ones(len(i)))], ["src", "dst", "weight"])


class EdgeSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "edgegen"

    def schema(self) -> str:
        return "src long, dst long, weight double"

    def reader(self, schema) -> EdgeReader:
        return EdgeReader(self.options)


def register(spark: SparkSession) -> None:
    spark.dataSource.register(EdgeSource)
