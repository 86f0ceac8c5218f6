"""The front door: pareto_join, its choice of method, its text form, its measures."""

from __future__ import annotations

import re
import time
from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import baselines as BL
from ..operators import paretojoins as P
from ..operators.skyline import by_group, skyline
from .shared import Metrics, moved
from .spec import Pref, Spec, parse_query

#: Joined rows up to which joining everything is cheaper than any bookkeeping.
TINY = 5_000_000

METHODS: dict[str, Callable[..., DataFrame]] = {
    "onesided": P.onesided_join,
    "twosided": P.twosided_join,
    "oneshot": P.oneshot_join,
    "join_then_skyline": BL.join_then_skyline,
    "naive_sql": BL.naive_sql,
    "sort_first_round_robin": lambda spec, **o: BL.sort_first_join(spec, "round_robin", **o),
    "sort_first_adaptive": lambda spec, **o: BL.sort_first_join(spec, "adaptive", **o),
    "iterative": BL.iterative_join,
    "preference_pruned": BL.preference_pruned_join,
}


def joined_rows(spec: Spec) -> int:
    """Rows of the join, from counts by key: each side is pre-aggregated, nothing is joined row by row."""
    sides = []
    for df, k, n in ((spec.left, 0, "x"), (spec.right, 1, "y")):
        sides.append(df.groupBy(*[F.col(p[k]).alias(f"_k{i}") for i, p in enumerate(spec.on)]).agg(F.count("*").alias(n)))
    return sides[0].join(sides[1], [f"_k{i}" for i in range(len(spec.on))]).agg(F.coalesce(F.sum(F.col("x") * F.col("y")), F.lit(0))).first()[0]


def choose_method(spec: Spec, rows: int | None = None) -> str:
    """one_sided_preferences, join_then_skyline for small joins, else oneshot; the layered loops on request."""
    if not spec.left_prefs or not spec.right_prefs:
        return "one_sided_preferences"
    return "join_then_skyline" if (joined_rows(spec) if rows is None else rows) <= TINY else "oneshot"


def pareto_join(left: DataFrame, right: DataFrame, on, left_prefs: list, right_prefs: list, method: str = "auto", nulls: str = "drop", scaling: str = "minmax", lossless: bool = False, expected_rows: int | None = None, **opts) -> DataFrame:
    """Joined rows that no other joined row dominates; equal vectors all stay.

    on: a column name, or (left, right) pairs. Preferences: Pref, (column, "MAX" or "MIN"), or a column name.
    Rows with a null key never join; with nulls="drop" rows with a null or NaN preference are left out,
    with "worst" such a value is below all others. A filter on the result is not the same as one on an input.
    expected_rows: about how many rows join, where that is known; "auto" then counts nothing.
    """
    return run_spec(Spec(left, right, on, left_prefs, right_prefs, nulls, scaling, lossless), method, expected_rows, **opts)


def run_spec(spec: Spec, method: str = "auto", expected_rows: int | None = None, **opts) -> DataFrame:
    method = choose_method(spec, expected_rows) if method == "auto" else method
    if method == "one_sided_preferences":
        return P.one_sided_preferences(spec)
    if method not in METHODS:
        raise ValueError(f"no method {method}")
    return METHODS[method](spec, **opts)


def pareto_join_many(tables: list[DataFrame], ons: list[list[tuple[str, str]]], prefs: list[list]) -> DataFrame:
    """More than two tables in a chain: each but the last key's rows are thinned to their skyline by all their key columns, then joined."""
    flat = [[p if isinstance(p, Pref) else Pref(*([p] if isinstance(p, str) else p)) for p in ps] for ps in prefs]
    keys: list[list[str]] = [[] for _ in tables]
    for i, on in enumerate(ons):
        keys[i] += [a for a, _ in on]
        keys[i + 1] += [b for _, b in on]
    from ..functions.encode import coded

    thin = []
    for df, ps, ks in zip(tables, flat, keys, strict=True):
        if ps:  # a row beaten by one with the same keys has the same partners
            data, codes = coded(df, ps, "drop", "t")
            df = by_group(data, codes, list(dict.fromkeys(ks))).drop(*codes)
        thin.append(df)
    joined = thin[0]
    for df, on in zip(thin[1:], ons, strict=True):
        joined = joined.join(df, reduce(lambda a, b: a & b, [joined[x] == df[y] for x, y in on]))
    return skyline(joined, [p for ps in flat for p in ps])


def pareto_sql(spark: SparkSession, text: str, method: str = "auto", **opts) -> DataFrame:
    """Runs the text form over temporary views."""
    words = text.replace(",", " ").split()
    names = {w for w in words if spark.catalog.tableExists(w)} if words else set()
    return run_spec(parse_query(text, {n: spark.table(n) for n in names}), method, **opts)


def iter_results(spec: Spec, method: str = "onesided", **opts):
    """Final results as they are found, a DataFrame for each step."""
    return (P.iter_onesided if method == "onesided" else P.iter_twosided)(spec, **opts)


def explain(spec: Spec, method: str = "auto") -> str:
    """The method, what it does, and Spark's plan of the plain join."""
    method = choose_method(spec) if method == "auto" else method
    plan = spec.joined()._jdf.queryExecution().toString()
    return f"method {method}\nkeys {spec.on}\npreferences {spec.left_prefs} / {spec.right_prefs}\n{plan}"


def explain_cost(df: DataFrame) -> dict[str, int]:
    """What moves data in a plan: its shuffles, broadcasts, sorts, Python steps and nested-loop joins, by count."""
    plan = df._jdf.queryExecution().executedPlan().toString()
    return {k: len(re.findall(rf"\b{p}", plan)) for k, p in {"shuffles": "Exchange ", "broadcasts": "BroadcastExchange ", "sorts": "Sort ", "python": "MapIn|FlatMapGroups|ArrowEval", "nested_loops": "BroadcastNestedLoopJoin|CartesianProduct"}.items()}


def report(runs: list[Metrics], base: str = "join_then_skyline") -> list[dict]:
    """Each run against the base method: share of joined rows saved, speed-up, comparisons saved."""
    by = next((m for m in runs if m.method == base), runs[0])
    ratio = lambda a, b: a / b if b else None
    return [
        {"method": m.method, "pruned": None if not by.join_rows else 1 - m.join_rows / by.join_rows, "speed_up": ratio(by.run_s, m.run_s), "fewer_checks": ratio(by.point_checks, m.point_checks), "result_rows": m.result_rows}
        for m in runs
    ]


def compare_exact(a: DataFrame, b: DataFrame) -> tuple[int, int]:
    """(rows missing from a, rows missing from b), as bags: precision and recall are 1 if both are 0."""
    b = b.select(*a.columns)
    return b.exceptAll(a).count(), a.exceptAll(b).count()


def timed(fn: Callable[[], DataFrame], runs: int = 5) -> tuple[float, list[float]]:
    """(mean, each) wall-clock seconds to the full result, which is not kept."""
    out = []
    for _ in range(runs):
        t = time.time()
        fn().write.format("noop").mode("overwrite").save()
        out.append(time.time() - t)
    return sum(out) / len(out), out


def measure(spec: Spec, method: str, runs: int = 1, **opts) -> Metrics:
    """Counters of the last of `runs` runs, and their mean seconds after preparation: seconds, rows scanned, comparisons, joined rows, size of the bounds, bytes moved, results."""
    took = []
    for _ in range(runs):
        m = Metrics()
        before = moved(spec.spark)[0]
        t = time.time()
        if method == "naive_sql":
            m.method, m.result_rows = method, METHODS[method](spec, **opts).count()
        else:
            METHODS[method](spec, metrics=m, **opts).write.format("noop").mode("overwrite").save()
        took.append(time.time() - t - m.prepare_s)
        _, m.shuffle_bytes, m.spill_bytes = moved(spec.spark, before)
    m.run_s = sum(took) / len(took)
    return m
