"""A Python data source of random cubes: cells are drawn where they are read."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


def _lengths(options: dict) -> list[int]:
    """The length of each mode: ``lengths`` by commas, or ``order`` times ``length``."""
    if "lengths" in options:
        return [int(n) for n in options["lengths"].split(",")]
    return [int(options.get("length", 1000))] * int(options.get("order", 3))


class _Part(InputPartition):
    def __init__(self, number: int, rows: int):
        self.number, self.rows = number, rows


class RandomTensorReader(DataSourceReader):
    def __init__(self, options: dict):
        self.lengths, self.nnz = _lengths(options), int(options.get("nnz", 10_000))
        self.seed, self.parts = int(options.get("seed", 1)), int(options.get("parts", 8))

    def partitions(self) -> list[_Part]:
        each = -(-self.nnz // self.parts)
        return [_Part(k, min(each, self.nnz - k * each)) for k in range(self.parts) if k * each < self.nnz]

    def read(self, part: _Part) -> Iterator[pa.RecordBatch]:
        rng = np.random.default_rng([self.seed, part.number])
        for lo in range(0, part.rows, 100_000):
            n = min(100_000, part.rows - lo)
            cols = [pa.array(rng.integers(0, length, n)) for length in self.lengths] + [pa.array(rng.integers(1, 51, n).astype(float))]
            yield pa.RecordBatch.from_arrays(cols, names=[*[f"m{k}" for k in range(len(self.lengths))], "val"])


class RandomTensorSource(DataSource):
    """``spark.read.format("random_tensor")`` with options length and order, or lengths; nnz, seed, parts."""

    @classmethod
    def name(cls) -> str:
        return "random_tensor"

    def schema(self) -> str:
        return ", ".join(f"m{k} long" for k in range(len(_lengths(self.options)))) + ", val double"

    def reader(self, schema) -> RandomTensorReader:
        return RandomTensorReader(self.options)
