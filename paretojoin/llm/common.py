"""Helpers that the training-data operators share."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.shared import clear, cut, drop_since, made, scratch, shared_dir, ship_package

__all__ = ["GAP", "clear", "cut", "drop_since", "lean", "made", "scratch", "session_of", "shared_dir", "ship_package", "table", "text_of", "unused", "without", "words_of", "row_key"]

#: Fixed value: what separates words.
GAP = r"[\x20\x09-\x0D]+"


def session_of(df: DataFrame) -> SparkSession:
    return df.sparkSession


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def unused(df: DataFrame, *wanted: str) -> list[str]:
    """The wanted names, each lengthened until no column of df (in any case) bears it: for columns that live inside an operator."""
    taken = {c.lower() for c in df.columns}
    out = []
    for name in wanted:
        while name.lower() in taken:
            name += "_"
        taken.add(name.lower())
        out.append(name)
    return out


def without(df: DataFrame, *made: str) -> DataFrame:
    """df without columns that bear the name of an output column: the operator's own takes their place."""
    low = {m.lower() for m in made}
    return df.select(*[F.col(f"`{c}`") for c in df.columns if c.lower() not in low])


def lean(df: DataFrame, most: int, kind: str = "lean") -> DataFrame:
    """df as a table, marked to be sent to all executors if it has at most `most` rows."""
    own = cut(df, kind)
    return F.broadcast(own) if own.count() <= most else own


def text_of(col: str = "text") -> Column:
    return F.coalesce(F.col(col), F.lit(""))


def words_of(text: Column) -> Column:
    """Words of the contract, [^\\x20\\x09-\\x0D]+, in order."""
    return F.filter(F.split(text, GAP), lambda w: w != "")


def row_key(*cols: str) -> Column:
    """Names a row by what it holds: equal rows share it, so a rerun task gives the same key."""
    return F.xxhash64(*cols)
