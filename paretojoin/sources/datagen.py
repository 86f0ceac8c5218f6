"""Synthetic sides: correlated, independent or anti-correlated attributes, from hashes of row numbers.

Any partitioning gives the same rows, and a rerun task gives them again.
"""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition
from pyspark.sql.types import StructType


def uniform(seed: int, *what) -> Column:
    """A number in [0, 1) from a hash."""
    h = F.xxhash64(*[w if isinstance(w, Column) else F.lit(w) for w in what], F.lit(seed))
    return F.shiftrightunsigned(h, 11).cast("double") / float(1 << 53)


def synthetic(spark: SparkSession, n: int, d: int = 2, dist: str = "independent", rate: float = 10.0, seed: int = 42, side: str = "l") -> DataFrame:
    """id, key, and d attributes, all prefixed by side. A row meets about `rate` rows of another such side of n rows."""
    keys = max(1, round(n / rate))
    i = F.col("id")
    df = spark.range(n).withColumn(f"{side}_key", F.floor(uniform(seed, i, -1, side) * keys).cast("long"))
    u = [uniform(seed, i, k, side) for k in range(d)]
    base = uniform(seed, i, -2, side)
    if dist == "independent":
        values = u
    elif dist == "correlated":
        values = [F.least(F.greatest(base + (x - 0.5) * 0.1, F.lit(0.0)), F.lit(1.0)) for x in u]
    elif dist == "anticorrelated":  # near a plane of constant sum
        level = 0.5 + (base - 0.5) * 0.1
        total = sum(u[1:], u[0])
        values = [F.least(F.greatest(x / total * level * d, F.lit(0.0)), F.lit(1.0)) for x in u]
    else:
        raise ValueError(f"no distribution {dist}")
    return df.select(i.alias(f"{side}_id"), f"{side}_key", *[v.alias(f"{side}{k}") for k, v in enumerate(values)])


def antidiagonal(spark: SparkSession, n: int, side: str = "l") -> DataFrame:
    """(x, n - x) under one key: with two such sides every joined row is a result."""
    return spark.range(n).select(F.col("id").alias(f"{side}_id"), F.lit(0).cast("long").alias(f"{side}_key"), F.col("id").cast("double").alias(f"{side}0"), (F.lit(n) - F.col("id")).cast("double").alias(f"{side}1"))


class _Slice(InputPartition):
    def __init__(self, first: int, end: int):
        self.first, self.end = first, end


class _Reader(DataSourceReader):
    def __init__(self, n: int, d: int, keys: int, seed: int, parts: int):
        self.n, self.d, self.keys, self.seed, self.parts = n, d, keys, seed, parts

    def partitions(self) -> list[InputPartition]:
        step = -(-self.n // self.parts)
        return [_Slice(a, min(a + step, self.n)) for a in range(0, self.n, step)]

    def read(self, partition: _Slice) -> Iterator:
        import numpy as np
        import pyarrow as pa

        for a in range(partition.first, partition.end, 10_000):
            i = np.arange(a, min(a + 10_000, partition.end), dtype=np.uint64)
            cols = []
            for k in range(self.d + 1):
                x = (i + np.uint64(1)) * np.uint64(0x9E3779B97F4A7C15) + np.uint64(k * 7919 + self.seed)
                x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
                x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
                cols.append(((x ^ (x >> np.uint64(31))) >> np.uint64(11)).astype(float) / float(1 << 53))
            yield pa.RecordBatch.from_arrays([pa.array(i.astype(np.int64)), pa.array((cols[0] * self.keys).astype(np.int64)), *[pa.array(c) for c in cols[1:]]], names=["id", "k", *[f"a{j + 1}" for j in range(self.d)]])


class SyntheticSource(DataSource):
    """spark.read.format("pareto_synthetic").option("n", ...).load(): id, k, a1..ad."""

    @classmethod
    def name(cls) -> str:
        return "pareto_synthetic"

    def _number(self, key: str, default: float) -> float:
        return float(self.options.get(key, default))

    def schema(self) -> str:
        return "id long, k long, " + ", ".join(f"a{j + 1} double" for j in range(int(self._number("d", 2))))

    def reader(self, schema: StructType) -> DataSourceReader:
        n = int(self._number("n", 1000))
        return _Reader(n, int(self._number("d", 2)), max(1, round(n / self._number("rate", 10))), int(self._number("seed", 42)), int(self._number("parts", 8)))
