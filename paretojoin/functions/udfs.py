"""Registered functions for SQL users: Z code, dominance, dominated count, a prefix's ancestors."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F


def register(spark: SparkSession) -> None:
    @F.pandas_udf("long")
    def pj_zcode(x: pd.Series, y: pd.Series, bits: pd.Series) -> pd.Series:
        a, c = x.to_numpy("int64"), y.to_numpy("int64")
        out = np.zeros(len(a), "int64")
        for b in range(int(bits.max()) if len(bits) else 0):
            out |= ((a >> b & 1) << (2 * b + 1)) | ((c >> b & 1) << (2 * b))
        return pd.Series(out)

    @F.pandas_udf("boolean")
    def pj_dominates(q: pd.Series, p: pd.Series) -> pd.Series:
        """Whether vector q dominates p; both have as many attributes in every row."""
        if not len(q):
            return pd.Series([], dtype="bool")
        a, b = np.stack(q.to_list()), np.stack(p.to_list())
        return pd.Series((a >= b).all(axis=1) & (a > b).any(axis=1))

    @F.pandas_udf("long")
    def pj_dominated_count(x: pd.Series, y: pd.Series, px: pd.Series, py: pd.Series) -> int:
        """Rows of the group that the point (px, py) dominates."""
        return int(((px >= x) & (py >= y) & ((px > x) | (py > y))).sum())

    @F.udtf(returnType="depth int, prefix long")
    class PjPrefixes:
        """All ancestors of a region's prefix, itself included, from the root down."""

        def eval(self, prefix: int, depth: int):
            for k in range(1, depth + 1):
                yield k, prefix >> (depth - k)

    spark.udf.register("pj_zcode", pj_zcode)
    spark.udf.register("pj_dominates", pj_dominates)
    spark.udf.register("pj_dominated_count", pj_dominated_count)
    spark.udtf.register("pj_prefixes", PjPrefixes)
