"""Bounded random walks, as a Python data source (each partition makes its own rows)."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

TOP = 35


def walk_array(ids: np.ndarray, length: int, top: int = TOP, seed: int = 42) -> np.ndarray:
    """One walk a row; a linear congruential generator an id, steps -2..2, reflected into 0..top."""
    state = (ids.astype(np.uint64) * np.uint64(6364136223846793005) + np.uint64(seed)) | np.uint64(1)
    pos = np.full(len(ids), top // 2, np.int64)
    out = np.empty((len(ids), length), np.int32)
    for i in range(length):
        state = state * np.uint64(6364136223846793005) + np.uint64(1442695040888963407)
        pos = pos + ((state >> np.uint64(33)) % np.uint64(5)).astype(np.int64) - 2
        out[:, i] = top - np.abs(np.mod(pos, 2 * top) - top)
    return out


class _Part(InputPartition):
    def __init__(self, low: int, high: int) -> None:
        self.low, self.high = low, high


class _Reader(DataSourceReader):
    def __init__(self, options: dict) -> None:
        self.n, self.length, self.first, self.seed = (int(options.get(k, d)) for k, d in (("n", 1000), ("length", 400), ("first", 0), ("seed", 42)))
        self.parts = int(options.get("partitions", max(1, self.n // 5000)))

    def partitions(self):
        cut = [self.n * i // self.parts for i in range(self.parts + 1)]
        return [_Part(a, b) for a, b in zip(cut, cut[1:])]

    def read(self, partition):
        for low in range(partition.low, partition.high, 2000):
            ids = np.arange(low, min(partition.high, low + 2000)) + self.first
            lines = walk_array(ids, self.length, seed=self.seed)
            flat = pa.ListArray.from_arrays(pa.array(np.arange(0, lines.size + 1, self.length), pa.int32()), pa.array(lines.ravel()))
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), flat], names=["piece_id", "line"])


class WalkSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "walks"

    def schema(self) -> str:
        return "piece_id long, line array<int>"

    def reader(self, schema):
        return _Reader(self.options)


def walks(spark: SparkSession, n: int = 1000, length: int = 400, first: int = 1_000_000, seed: int = 42) -> DataFrame:
    spark.dataSource.register(WalkSource)
    return spark.read.format("walks").options(n=n, length=length, first=first, seed=seed).load()
