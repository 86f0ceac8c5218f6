"""Joins that Spark has no operator for, as compositions of equi-joins and windows."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def range_join(points: DataFrame, ranges: DataFrame, value: str, low: str, high: str, width: float, on: list[str] | None = None) -> DataFrame:
    """Rows of points whose value lies in [low, high] of a range: an equi-join on bins of `width`, then the exact test.

    Each range is dealt to the bins it touches, each point to its own, so no pair meets twice.
    """
    bins = lambda c: F.floor(F.col(c) / F.lit(width))
    p = points.withColumn("_bin", bins(value))
    r = ranges.withColumn("_bin", F.explode(F.sequence(bins(low), bins(high))))
    return p.join(r, [*(on or []), "_bin"]).where(F.col(value).between(F.col(low), F.col(high))).drop("_bin")


def asof_join(left: DataFrame, right: DataFrame, by: str, at: str, value: str, name: str, seconds: int = 86_400) -> DataFrame:
    """For each left row the latest right value of its key before or at its time; None without one, and for a null key or time.

    A key is dealt to bins of time, each sorted on its own, so a key with a large share of all rows is no single task's;
    what the bins before hold is carried as one row for each key and bin. Of equal times the largest value counts.
    """
    kind = right.schema[value].dataType
    bin_ = F.floor(F.unix_micros(F.col(at).cast("timestamp")) / F.lit(seconds * 1_000_000))
    both = left.withColumns({"_v": F.lit(None).cast(kind), "_side": F.lit(1)}).unionByName(
        right.where(F.col(value).isNotNull()).select(by, at, F.col(value).alias("_v")).withColumn("_side", F.lit(0)), allowMissingColumns=True
    )
    both = both.withColumn("_bin", bin_)
    held = both.groupBy(F.col(by).alias("_by"), F.col("_bin").alias("_at")).agg(F.max(F.when(F.col("_side") == 0, F.struct(F.col(at).alias("t"), F.col("_v").alias("v")))).alias("_m"))
    before = Window.partitionBy("_by").orderBy("_at").rowsBetween(Window.unboundedPreceding, -1)
    carried = held.where("_by is not null and _at is not null").select("_by", "_at", F.last("_m", ignorenulls=True).over(before)["v"].alias("_carried"))
    inside = Window.partitionBy(by, "_bin").orderBy(at, "_side", F.col("_v")).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    found = both.withColumn("_in", F.last("_v", ignorenulls=True).over(inside)).where("_side = 1").join(carried, (F.col(by) == F.col("_by")) & (F.col("_bin") == F.col("_at")), "left")
    known = F.col(by).isNotNull() & F.col(at).isNotNull()
    return found.withColumn(name, F.when(known, F.coalesce("_in", "_carried"))).drop("_v", "_side", "_bin", "_by", "_at", "_in", "_carried")


def interval_join(left: DataFrame, right: DataFrame, by: str, left_at: str, right_at: str, seconds: int) -> DataFrame:
    """Right rows of the same key within `seconds` after a left row; right rows have `by` under the same name."""
    bin_ = lambda c: F.floor(F.unix_micros(c) / F.lit(seconds * 1_000_000))
    a = left.withColumn("_bin", F.explode(F.array(bin_(left_at), bin_(left_at) + 1)))
    b = right.withColumn("_bin", bin_(right_at))
    gap = F.unix_micros(F.col(right_at)) - F.unix_micros(F.col(left_at))
    return a.join(b, [by, "_bin"]).where((gap > 0) & (gap <= seconds * 1_000_000)).drop("_bin")
