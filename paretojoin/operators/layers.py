"""Layers: bands of the largest scaled attribute, best first."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.encode import Side

MAX_EXACT = 20_000


@dataclass
class Layer:
    number: int
    rows: int
    top: float
    bottom: float


def thresholds(df: DataFrame, value: str, n: int, first: int, growth: int) -> list[float]:
    """Lower edges of bands of first, first * growth, ... rows, from the top."""
    shares, seen, size = [], 0, first
    while seen + size < n:
        seen += size
        shares.append(1 - seen / n)
        size *= growth
    if not shares:
        return []
    return sorted(set(df.agg(F.percentile_approx(value, shares, 10_000)).first()[0]), reverse=True)


def assign_layers(df: DataFrame, value: str, mode: str = "batched", first: int | None = None, growth: int = 4, name: str = "_layer", n: int | None = None) -> DataFrame:
    """df with its layer number, 0 for the best. exact: one for each distinct value; batched: growing bands; none: one for all.

    Numbers come from a small table of values or from a few thresholds, never from a window over all rows.
    """
    if mode == "none":
        return df.withColumn(name, F.lit(0))
    if mode == "exact":
        values = [r[0] for r in df.select(value).distinct().orderBy(F.desc(value)).limit(MAX_EXACT + 1).collect()]
        if len(values) > MAX_EXACT:
            raise ValueError(f"more than {MAX_EXACT} layers: use batched ones")
        small = df.sparkSession.createDataFrame([(v, i) for i, v in enumerate(values)], f"_v double, {name} int")
        return df.join(F.broadcast(small), F.col(value) == F.col("_v")).drop("_v")
    if mode != "batched":
        raise ValueError(f"no layering {mode}")
    n = df.count() if n is None else n
    edges = thresholds(df, value, n, first or max(1_000, n // 64), growth)
    return df.withColumn(name, sum(((F.col(value) < e).cast("int") for e in edges), F.lit(0)))


def layer_list(df: DataFrame, value: str, name: str = "_layer") -> list[Layer]:
    rows = df.groupBy(name).agg(F.count("*").alias("n"), F.max(value).alias("top"), F.min(value).alias("bottom")).orderBy(name).collect()
    return [Layer(r[0], r[1], r[2], r[3]) for r in rows]


def extreme_point(top: float, d: int) -> list[float]:
    """Upper bound of all rows of a layer and those after it."""
    return [top] * d


def layered(side: Side, mode: str, first: int | None, growth: int) -> Side:
    """The side with its layer numbers."""
    name = side.col("layer")
    df = assign_layers(side.df, side.col("max"), mode, first, growth, name, side.rows)
    return Side(df, side.raw, side.tag, side.bits, side.depth, side.rows)
