"""Synthetic graphs as a data source: ``spark.read.format("graphgen").option("kind", "lollipop").option("n", 1000).load()``."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

#: Edges made at once.
BATCH = 1 << 16


def _pairs(k: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The k-th pair (a, b), a < b, counted by b and then a."""
    b = ((1 + np.sqrt(1 + 8 * k.astype(np.float64))) / 2).astype(np.int64)
    b -= b * (b - 1) // 2 > k  # the root may be one off either way
    b += (b + 1) * b // 2 <= k
    return k - b * (b - 1) // 2, b


def _mixed(k: np.ndarray, seed: int) -> np.ndarray:
    """64 well-mixed bits for each number, the same in every task."""
    x = (k.astype(np.uint64) + np.uint64(1)) * np.uint64(0x9E3779B97F4A7C15) + np.uint64(seed)
    x = (x ^ x >> np.uint64(32)) * np.uint64(0xD6E8FEB86659FD93)
    x = (x ^ x >> np.uint64(32)) * np.uint64(0xD6E8FEB86659FD93)
    return x ^ x >> np.uint64(32)


def _unit(bits: np.ndarray) -> np.ndarray:
    return (bits >> np.uint64(11)).astype(np.float64) / (1 << 53)


def edge_count(kind: str, n: int, stick: int, degree: int) -> int:
    """How many edges a graph has, known before any is made."""
    counts = {"path": n - 1, "ring": n if n > 1 else 0, "star": n - 1, "complete": n * (n - 1) // 2, "lollipop": n * (n - 1) // 2 + stick, "skewed": n * degree}
    if kind not in counts:
        raise ValueError(f"kind {kind}; one of {', '.join(counts)}")
    return max(0, counts[kind])


def edges(kind: str, n: int, k: np.ndarray, seed: int = 0) -> tuple[np.ndarray, np.ndarray]:
    """Ends of the edges numbered ``k``. Vertices are 0 to n - 1; a lollipop's stick goes on from n - 1."""
    if kind == "path":
        return k, k + 1
    if kind == "ring":
        return k, (k + 1) % n
    if kind == "star":
        return k + 1, np.zeros_like(k)
    if kind == "complete":
        return _pairs(k)
    if kind == "lollipop":
        candy = n * (n - 1) // 2
        a, b = _pairs(np.minimum(k, max(0, candy - 1)))
        stick = k - candy + n - 1
        return np.where(k < candy, a, stick), np.where(k < candy, b, stick + 1)
    src = (_unit(_mixed(k, seed)) * n).astype(np.int64)
    return src, (_unit(_mixed(k, seed + 1)) ** 3 * n).astype(np.int64)  # small ids are hubs


class _Range(InputPartition):
    def __init__(self, start: int, end: int):
        self.start, self.end = start, end


class _Reader(DataSourceReader):
    def __init__(self, options: dict):
        self.kind, self.n, self.seed = options.get("kind", "lollipop"), int(options.get("n", 100)), int(options.get("seed", 0))
        self.total = edge_count(self.kind, self.n, int(options.get("stick", self.n)), int(options.get("degree", 8)))
        self.parts = int(options.get("partitions", max(1, min(10_000, self.total >> 20))))

    def partitions(self) -> list[_Range]:
        cuts = [self.total * p // self.parts for p in range(self.parts + 1)]
        return [_Range(a, b) for a, b in zip(cuts, cuts[1:], strict=False)]

    def read(self, partition: _Range) -> Iterator[pa.RecordBatch]:
        for at in range(partition.start, partition.end, BATCH):
            src, dst = edges(self.kind, self.n, np.arange(at, min(at + BATCH, partition.end), dtype=np.int64), self.seed)
            yield pa.RecordBatch.from_arrays([pa.array(src, pa.int64()), pa.array(dst, pa.int64())], ["src", "dst"])


class GraphSource(DataSource):
    """Options: ``kind`` (path, ring, star, complete, lollipop, skewed), ``n`` vertices, ``stick`` (lollipop), ``degree`` and ``seed`` (skewed), ``partitions``.

    An edge follows from its number alone: tasks take ranges of numbers, hold one batch, and give the same rows when run again.
    """

    @classmethod
    def name(cls) -> str:
        return "graphgen"

    def schema(self) -> str:
        return "src BIGINT, dst BIGINT"

    def reader(self, schema) -> _Reader:
        return _Reader(self.options)


def generate(spark: SparkSession, kind: str, **options: int) -> DataFrame:
    spark.dataSource.register(GraphSource)
    return spark.read.format("graphgen").option("kind", kind).options(**options).load()
