"""Synthetic outcomes of a named kind from two deviates, those of given rows or drawn ones.

``of_rows`` takes the deviates of a table. A Python data source draws them:
``spark.read.format("tradeoff_synth")``; options: n (values of t), size (outcomes per grid), kind (independent, correlated,
anticorrelated), seed, partitions. Every partition draws its own values of t.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

SCHEMA = "ds string, t long, x long, y long"


def second(kind: str, u: np.ndarray, v: np.ndarray) -> np.ndarray:
    """y of the kind beside x = u, both in 0..9999."""
    y = {"independent": v, "correlated": u + (v - 5000) // 5, "anticorrelated": 9999 - u + (v - 5000) // 5}[kind]
    return np.clip(y, 0, 9999)


def of_rows(rows: DataFrame, kind: str) -> DataFrame:
    """One outcome for every row (t, u, v)."""

    def run(batches):
        for batch in batches:
            t, u, v = (batch.column(k).to_numpy() for k in range(3))
            yield pa.RecordBatch.from_arrays([pa.array([kind] * len(t), pa.string()), pa.array(t), pa.array(u), pa.array(second(kind, u, v))], ["ds", "t", "x", "y"])

    return rows.select("t", "u", "v").mapInArrow(run, SCHEMA)


def draw(kind: str, size: int, t: int, seed: int) -> tuple[np.ndarray, np.ndarray]:
    rng = np.random.default_rng([seed, t])
    u, v = rng.integers(0, 10_000, size), rng.integers(0, 10_000, size)
    return u, second(kind, u, v)


class SynthSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "tradeoff_synth"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema) -> "SynthReader":
        return SynthReader(self.options)


class SynthReader(DataSourceReader):
    def __init__(self, options):
        self.n, self.size = int(options.get("n", 100)), int(options.get("size", 1000))
        self.kind, self.seed, self.parts = options.get("kind", "independent"), int(options.get("seed", 1)), int(options.get("partitions", 8))

    def partitions(self):
        return [InputPartition(k) for k in range(min(self.parts, self.n))]

    def read(self, partition):
        step = min(self.parts, self.n)
        for t in range(partition.value, self.n, step):
            x, y = draw(self.kind, self.size, t, self.seed)
            yield pa.RecordBatch.from_arrays([pa.array([self.kind] * len(x)), pa.array(np.full(len(x), t)), pa.array(x), pa.array(y)], ["ds", "t", "x", "y"])


def register(spark) -> None:
    spark.dataSource.register(SynthSource)
