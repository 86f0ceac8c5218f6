"""Readers with explicit columns or schemas, and sinks."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType


def table(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    """A given table; only the named columns are read."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def typed(spark: SparkSession, kind: str, path: str, schema: StructType | str, **options: str) -> DataFrame:
    """CSV, JSON, ORC or Parquet with a given schema, so nothing is inferred by an extra scan."""
    return spark.read.schema(schema).options(**options).format(kind).load(path)


def write_clustered(df: DataFrame, path: str, key: list[str], order: list[str], files: int = 8, partition_by: list[str] | None = None) -> None:
    """Files by key hash, each ordered by key and Z code: row groups then hold narrow ranges of both."""
    out = df.repartition(files, *key).sortWithinPartitions(*key, *order).write.mode("overwrite")
    (out.partitionBy(*partition_by) if partition_by else out).parquet(path)


def write_bucketed(df: DataFrame, name: str, key: list[str], order: list[str], buckets: int = 8) -> None:
    """A bucketed and sorted table: two such tables join on the key without a shuffle."""
    df.write.mode("overwrite").bucketBy(buckets, *key).sortBy(*key, *order).saveAsTable(name)


def storage_report(spark: SparkSession, path: str) -> dict[str, int]:
    """Files and bytes under a path, by Hadoop's own file system."""
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    summary = where.getFileSystem(spark._jsparkSession.sessionState().newHadoopConf()).getContentSummary(where)
    return {"files": summary.getFileCount(), "bytes": summary.getLength()}


def index_sizes(df: DataFrame, key: str, z: str, base: str) -> dict[str, int]:
    """Bytes of a key index and of a key and Z index over the same rows."""
    out = {}
    for name, cols in (("key", [key]), ("key_z", [key, z])):
        df.select(*cols).repartition(4, key).sortWithinPartitions(*cols).write.mode("overwrite").option("compression", "none").option("parquet.enable.dictionary", "false").parquet(f"{base}/{name}")
        out[name] = storage_report(df.sparkSession, f"{base}/{name}")["bytes"]
    return out


def noop(df: DataFrame) -> None:
    """Runs everything, keeps nothing: for timing."""
    df.write.format("noop").mode("overwrite").save()


def part_supply(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Supply of parts, derived from the order lines; sums of whole numbers are exact in any order."""
    line = table(spark, sf_dir, "lineitem", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice")
    return line.groupBy(F.col("l_partkey").alias("ps_partkey"), F.col("l_suppkey").alias("ps_suppkey")).agg(F.sum("l_quantity").alias("availqty"), F.max(F.col("l_extendedprice") / F.col("l_quantity")).alias("supplycost"))
