"""Common scale, layers' values, Z codes and regions, as column expressions."""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

import numpy as np
from pyspark.sql import Column, DataFrame, Observation
from pyspark.sql import functions as F

from ..plans.spec import Pref


@dataclass(frozen=True)
class Scaler:
    """An increasing map of each attribute's code to [0, 1]; kept as break points, linear between them."""

    how: str
    points: tuple[tuple[float, ...], ...]

    def scaled(self, i: int, c: Column) -> Column:
        if self.how == "none":
            return c
        at = self.points[i]
        if self.how == "minmax":
            lo, hi = at[0], at[-1]
            return (c - lo) / (hi - lo) if hi > lo else F.when(c.isNotNull(), 0.0)
        steps = reduce(lambda a, b: a + b, [(c > x).cast("int") for x in at])
        return steps / float(len(at))


def fit_scaler(df: DataFrame, codes: list[str], how: str = "minmax", parts: int = 64) -> Scaler:
    """One aggregate over df. minmax: linear; quantile: by approximate percentiles; none: as it is."""
    if how == "none" or not codes:
        return Scaler("none", ())
    if how == "minmax":
        row = df.agg(*[f(c) for c in codes for f in (F.min, F.max)]).first()
        ends = [(row[2 * i], row[2 * i + 1]) for i in range(len(codes))]
        return Scaler(how, tuple((a, b) if a is not None and np.isfinite([a, b]).all() else (0.0, 0.0) for a, b in ends))
    if how == "quantile":
        share = [k / parts for k in range(1, parts)]
        row = df.agg(*[F.percentile_approx(c, share, 10_000) for c in codes]).first()
        return Scaler(how, tuple(tuple(sorted(set(x or [0.0]))) for x in row))
    raise ValueError(f"no scaling {how}")


def with_layer_max(df: DataFrame, cols: list[str], name: str = "layer_max") -> DataFrame:
    """The largest preference value of each row."""
    return df.withColumn(name, F.greatest(*cols) if len(cols) > 1 else F.col(cols[0]))


def grid_code(c: Column, bits: int) -> Column:
    """Cell 0..2^bits-1 of a value in [0, 1]."""
    return F.least(F.greatest(F.floor(c * (1 << bits)), F.lit(0)), F.lit((1 << bits) - 1)).cast("long")


def zcode(cols: list[Column], bits: int) -> Column:
    """Morton code: bits of all coordinates by turns, the first coordinate leading; at most 63 bits."""
    d = len(cols)
    if d * bits > 63:
        raise ValueError("more than 63 bits: use fewer for each attribute")
    parts = [F.shiftleft(F.shiftright(c.cast("long"), b).bitwiseAND(F.lit(1).cast("long")), b * d + (d - 1 - i)) for i, c in enumerate(cols) for b in range(bits)]
    return reduce(lambda x, y: x.bitwiseOR(y), parts)


def zdecode(z: Column, d: int, bits: int) -> list[Column]:
    """The coordinates of a code."""
    one = F.lit(1).cast("long")
    return [reduce(lambda x, y: x.bitwiseOR(y), [F.shiftleft(F.shiftright(z.cast("long"), b * d + (d - 1 - i)).bitwiseAND(one), b) for b in range(bits)]) for i in range(d)]


def region_prefix(z: Column, depth: int, d: int, bits: int) -> Column:
    """The leading `depth` bits of a code."""
    return F.shiftright(z, d * bits - depth)


def region_corners(prefix: Column, depth: int, d: int, bits: int) -> tuple[list[Column], list[Column]]:
    """Lower and upper corner: the rest of the code filled with zeros and with ones."""
    rest = d * bits - depth
    low = F.shiftleft(prefix.cast("long"), rest)
    return zdecode(low, d, bits), zdecode(low.bitwiseOR(F.lit((1 << rest) - 1).cast("long")), d, bits)


def z_of(point: list[int], bits: int) -> int:
    """zcode for one point, on the driver."""
    d = len(point)
    return sum(((int(c) >> b) & 1) << (b * d + (d - 1 - i)) for i, c in enumerate(point) for b in range(bits))


def corners_of(prefix: int, depth: int, d: int, bits: int) -> tuple[list[int], list[int]]:
    """region_corners for one prefix, on the driver."""
    rest = d * bits - depth
    low, high = prefix << rest, (prefix << rest) | ((1 << rest) - 1)
    point = lambda z: [sum(((z >> (b * d + (d - 1 - i))) & 1) << b for b in range(bits)) for i in range(d)]
    return point(low), point(high)


def region_test(point: list, lo: list, hi: list) -> str:
    """whole: point dominates the upper corner, so every cell; none: not even the lower one; else maybe."""

    def beats(q: list, p: list) -> bool:
        return all(x >= y for x, y in zip(q, p)) and any(x > y for x, y in zip(q, p))

    return "whole" if beats(point, hi) else "maybe" if beats(point, lo) else "none"


def coded(df: DataFrame, prefs: list[Pref], nulls: str, tag: str) -> tuple[DataFrame, list[str]]:
    """df with a double for each preference; rows that cannot be compared are dropped, or worst of all."""
    kinds = {f.name: f.dataType for f in df.schema.fields}
    names = [f"_{tag}{i}" for i in range(len(prefs))]
    out = df.withColumns({n: p.code(kinds[p.col]) for n, p in zip(names, prefs, strict=True)}) if prefs else df
    if nulls == "worst":
        return out.withColumns({n: F.coalesce(F.col(n), F.lit(float("-inf"))) for n in names}) if names else out, names
    return (out.where(reduce(lambda a, b: a & b, [F.col(n).isNotNull() for n in names])) if names else out), names


@dataclass
class Side:
    """An encoded side: codes (raw), scaled values, their largest and smallest, cell code and region."""

    df: DataFrame
    raw: list[str]
    tag: str
    bits: int
    depth: int
    rows: int | None = None

    @property
    def d(self) -> int:
        return len(self.raw)

    def col(self, what: str) -> str:
        return f"_{self.tag}_{what}"


def observed_scaler(codes: list[str], values: dict) -> Scaler:
    """The linear scaler from smallest and largest codes that a write has observed (names lo0, hi0, ...)."""
    ends = [(values[f"lo{i}"], values[f"hi{i}"]) for i in range(len(codes))]
    return Scaler("minmax", tuple((a, b) if a is not None and np.isfinite([a, b]).all() else (0.0, 0.0) for a, b in ends))


def extremes(codes: list[str]) -> list[Column]:
    """The aggregates of observed_scaler, and n, the number of rows."""
    return [F.count(F.lit(1)).alias("n"), *[f(c).alias(f"{k}{i}") for i, c in enumerate(codes) for f, k in ((F.min, "lo"), (F.max, "hi"))]]


def encode_side(df: DataFrame, prefs: list[Pref], tag: str, scaling: str, nulls: str, depth: int, bits: int | None = None, keep=None) -> Side:
    """Narrow expressions on df after one aggregate for the scale.

    keep: stores a frame and returns it as a table. It is called first if df is not a plain scan, so that what
    df costs is paid once; its scale is then observed while it is written.
    """
    out, raw = coded(df, prefs, nulls, tag)
    d = len(raw)
    bits = bits or min(10, 62 // max(d, 1))
    depth = min(depth, d * bits)
    values = None
    if keep is not None and "Exchange" in out._jdf.queryExecution().executedPlan().toString():
        seen = Observation()
        out = keep(out.observe(seen, *extremes(raw)))
        values = seen.get
    elif scaling == "minmax":
        values = out.agg(*extremes(raw)).first().asDict()
    scaler = observed_scaler(raw, values) if scaling == "minmax" else fit_scaler(out, raw, scaling)
    scaled = [f"_{tag}n{i}" for i in range(d)]
    out = out.withColumns({s: F.coalesce(scaler.scaled(i, F.col(r)), F.lit(0.0)) for i, (s, r) in enumerate(zip(scaled, raw, strict=True))})
    one = d == 1
    cells = [grid_code(F.col(s), bits) for s in scaled]
    out = out.withColumns({f"_{tag}_max": F.col(scaled[0]) if one else F.greatest(*scaled), f"_{tag}_min": F.col(scaled[0]) if one else F.least(*scaled), f"_{tag}_z": zcode(cells, bits)})
    out = out.withColumn(f"_{tag}_region", region_prefix(F.col(f"_{tag}_z"), depth, d, bits))
    return Side(out, raw, tag, bits, depth, None if values is None else values["n"])
