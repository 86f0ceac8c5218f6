"""Streams of events: windowed counts, skylines of window activity, joins, deduplication."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.skyline import skyline
from ..plans.shared import kept_folder

EVENTS = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def read_events(spark: SparkSession, sf_dir: str, max_files: int | None = None) -> DataFrame:
    """The events table, one file or many, as a stream; its own schema names the columns.

    Its files are in no order of time, so all of them make one batch, in which no row is late; max_files makes more batches.
    """
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    reader = spark.readStream.schema(schema)
    # a pattern, as a stream's plain path must be a folder
    return (reader.option("maxFilesPerTrigger", max_files) if max_files else reader).parquet(f"{sf_dir}/[e]vents.parquet")


def drained(stream: DataFrame, name: str, mode: str = "complete", checkpoint: str | None = None) -> DataFrame:
    """Runs a stream over what is there into a table of the shared folder, and returns it; rows never come to the driver.

    Each batch has a folder by its number, so one that is run again replaces its own; in complete mode the last one holds all.
    """
    spark = stream.sparkSession
    path, numbers = kept_folder(spark, name), set()

    def keep(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/rows/{number}")
        numbers.add(number)

    writer = stream.writeStream.queryName(name).outputMode(mode).trigger(availableNow=True).foreachBatch(keep)
    writer.option("checkpointLocation", checkpoint or f"{path}/state").start().awaitTermination()
    if not numbers:
        return spark.createDataFrame([], stream.schema)
    last = sorted(numbers)[-1:] if mode == "complete" else sorted(numbers)
    return spark.read.schema(stream.schema).parquet(*[f"{path}/rows/{k}" for k in last])


def tumbling(events: DataFrame, size: str = "1 day", late: str = "1 hour") -> DataFrame:
    w = events.withWatermark("ts", late).groupBy(F.window("ts", size).alias("w"), "event_type").agg(F.count("*").alias("n"))
    return w.select(F.unix_seconds("w.start").alias("start_s"), "event_type", "n")


def sliding(events: DataFrame, size: str = "1 day", step: str = "6 hours", late: str = "1 hour") -> DataFrame:
    w = events.withWatermark("ts", late).groupBy(F.window("ts", size, step).alias("w")).agg(F.count("*").alias("n"))
    return w.select(F.unix_seconds("w.start").alias("start_s"), "n")


def sessions(events: DataFrame, gap: str = "2 hours", late: str = "1 hour") -> DataFrame:
    """Sessions of each user; a watermark bounds their state."""
    w = events.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n"))
    return w.select(F.unix_micros("w.start").alias("start_us"), "user_id", "n")


def activity(events: DataFrame, size: str = "1 day", late: str = "1 hour") -> DataFrame:
    """Each user's count and largest value in each window."""
    w = events.withWatermark("ts", late).groupBy(F.window("ts", size).alias("w"), "user_id").agg(F.count("*").cast("double").alias("n"), F.max("value").alias("top"))
    return w.select(F.unix_seconds("w.start").alias("start_s"), "user_id", "n", "top")


def window_skyline(batch: DataFrame) -> DataFrame:
    return skyline(batch, ["n", "top"], partition_by=["start_s"])


class RunningSkyline:
    """foreachBatch sink: the skyline of each group so far, as sky(S + new) = sky(sky(S) + new).

    Every batch reads the state of the largest number below its own and writes the next one under its number, so
    a batch that is run again gives the same state, and a restarted stream finds its state in the folder. A state
    counts once it is written whole.
    """

    def __init__(self, path: str, prefs: list, keys: list[str]):
        self.path, self.prefs, self.keys = path, prefs, keys

    def numbers(self, spark: SparkSession) -> list[int]:
        """Numbers of the states that are whole, by Hadoop's own file system."""
        where = spark._jvm.org.apache.hadoop.fs.Path(self.path)
        fs = where.getFileSystem(spark._jsparkSession.sessionState().newHadoopConf())
        if not fs.exists(where):
            return []
        found = [s.getPath() for s in fs.listStatus(where)]
        done = spark._jvm.org.apache.hadoop.fs.Path
        return sorted(int(p.getName()) for p in found if p.getName().isdigit() and fs.exists(done(p, "_SUCCESS")))

    def __call__(self, batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession
        before = [k for k in self.numbers(spark) if k < number]
        if before:
            batch = batch.unionByName(spark.read.schema(batch.schema).parquet(f"{self.path}/{before[-1]}"))
        skyline(batch, self.prefs, partition_by=self.keys).write.mode("overwrite").parquet(f"{self.path}/{number}")

    def state(self, spark: SparkSession) -> DataFrame:
        return spark.read.parquet(f"{self.path}/{self.numbers(spark)[-1]}")


def with_static(events: DataFrame, static: DataFrame, key: str) -> DataFrame:
    """Each event with its row of a table that does not change."""
    return events.join(static, key)


def clicks_with_purchases(events: DataFrame, within: str = "1 hour", late: str = "2 hours", first: str = "click", then: str = "purchase") -> DataFrame:
    """Pairs of a user's events, the second within a time of the first; watermarks on both sides bound the state."""
    a = events.where(F.col("event_type") == first).select(F.col("event_id").alias("first_id"), F.col("user_id").alias("first_user"), F.col("ts").alias("first_ts")).withWatermark("first_ts", late)
    b = events.where(F.col("event_type") == then).select(F.col("event_id").alias("then_id"), F.col("user_id").alias("then_user"), F.col("ts").alias("then_ts")).withWatermark("then_ts", late)
    return a.join(b, F.expr(f"first_user = then_user AND then_ts > first_ts AND then_ts <= first_ts + INTERVAL {within}"))


def distinct_events(events: DataFrame, late: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])
