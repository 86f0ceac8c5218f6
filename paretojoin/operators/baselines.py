"""Plans the layered joins are compared with. All are exact; what is known of some is little, so counters are indicative."""

from __future__ import annotations

import time
from functools import reduce

import numpy as np
from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from ..functions.encode import Side, coded, encode_side
from ..plans.shared import Metrics, cut
from ..plans.spec import Spec, dominates
from .bounds import Marks
from .paretojoins import Run, Stored, _numbers, both, one_sided_preferences
from .skyline import MAX_POINTS, by_group, seed_points, skyline, sky, vectors, without_beaten


def join_then_skyline(spec: Spec, algo: str = "seed", metrics: Metrics | None = None) -> DataFrame:
    """Everything is joined, then reduced."""
    m = metrics if metrics is not None else Metrics()
    m.method, began = m.method or "join_then_skyline", time.time()
    left, lc = coded(spec.left, spec.left_prefs, spec.nulls, "l")
    right, rc = coded(spec.right, spec.right_prefs, spec.nulls, "r")
    counter, codes = spec.spark.sparkContext.accumulator(0), lc + rc
    seen = Observation()
    joined = spec.joined(left, right).observe(seen, F.count(F.lit(1)).alias("n"))
    if algo == "antijoin":
        out = skyline(cut(joined, "pj-joined"), codes, "antijoin").select(*spec.columns)
    else:
        joined = cut(joined, "pj-joined")
        points = seed_points(joined, codes, 200) if algo == "seed" else np.zeros((0, len(codes)))
        out = cut(sky(without_beaten(joined, codes, points, counter), codes, counter).select(*spec.columns), "pj-jts")
    m.join_rows, m.point_checks, m.run_s, m.result_rows = seen.get["n"], counter.value, time.time() - began, out.count()
    return out


def naive_sql(spec: Spec) -> DataFrame:
    """The definition as SQL, NOT EXISTS over the join; for small tables."""
    left, lc = coded(spec.left, spec.left_prefs, spec.nulls, "l")
    right, rc = coded(spec.right, spec.right_prefs, spec.nulls, "r")
    codes = lc + rc
    at_least = " AND ".join(f"q.{c} >= p.{c}" for c in codes)
    more = " OR ".join(f"q.{c} > p.{c}" for c in codes)
    cols = ", ".join(f"p.`{c}`" for c in spec.columns)
    return spec.spark.sql(f"SELECT {cols} FROM {{joined}} p WHERE NOT EXISTS (SELECT 1 FROM {{joined}} q WHERE {at_least} AND ({more}))", joined=spec.joined(left, right))


def covered(seen: Side, marks: Marks, other_top: float) -> np.ndarray:
    """Codes on the seen side that settle its rows for everything unseen of the other: results whose companion lies above the frontier."""
    raw, _, bound = marks.side(seen.tag)
    return raw[bound > other_top]


def not_covered(df: DataFrame, side: Side, points: np.ndarray, counter) -> DataFrame:
    """Rows that no point reaches in every attribute (ties count as reached: the companion is strictly better)."""
    if not len(points):
        return df
    sent = df.sparkSession.sparkContext.broadcast(points)
    raw = side.raw

    def rows(batches):
        import pyarrow as pa

        for b in batches:
            x = np.stack([b.column(c).to_numpy().astype(float) for c in raw], axis=1)
            hit = np.zeros(len(x), bool)
            for a in range(0, len(sent.value), 64):
                hit |= (sent.value[None, a : a + 64] >= x[:, None]).all(axis=2).any(axis=1)
            counter.add(len(x) * len(sent.value))
            yield b.filter(pa.array(~hit))

    return df.mapInArrow(rows, df.schema)


def sort_first_join(spec: Spec, pull: str = "round_robin", block: int | None = None, growth: int = 1, max_marks: int = 2_000, metrics: Metrics | None = None) -> DataFrame:
    """Single pass over both inputs sorted by their largest attribute; blocks are pulled by turns or from the higher frontier.

    A new block meets the seen rows of the other side. Pruning is row by row: a row is left out once a result
    reaches it and the result's companion lies above the other frontier. The scan ends when seen rows of both
    sides and the two frontiers are covered. Rows found early can fall to later ones, so all meet all in the end.
    """
    if not spec.left_prefs or not spec.right_prefs:
        return one_sided_preferences(spec)
    t = time.time()
    run = Run(spec, 1, metrics, "tight", max_marks, keep=lambda df: cut(df, "pj-side"))
    m = run.metrics
    m.method = m.method or f"sort_first_{pull}"

    def stored(side: Side) -> Stored:
        n = side.rows if side.rows is not None else side.df.count()
        return Stored(side, "batched", block or max(2_500, n // 8), growth, "layers", [], 0)

    sides = dict(zip("lr", both(stored, run.left, run.right)))
    layers = {k: sides[k].layers for k in sides}
    m.prepare_s = time.time() - t
    began = time.time()
    at = {"l": 0, "r": 0}
    top = lambda tag: layers[tag][at[tag]].top if at[tag] < len(layers[tag]) else -np.inf
    turn = "l"
    while at["l"] < len(layers["l"]) or at["r"] < len(layers["r"]):
        if pull == "adaptive" and at["l"] and at["r"]:
            turn = "l" if top("l") >= top("r") else "r"
        if at[turn] >= len(layers[turn]):
            turn = "r" if turn == "l" else "l"
        other = "r" if turn == "l" else "l"
        layer = layers[turn][at[turn]]
        new = sides[turn].read(sides[turn].number == at[turn])
        seen = sides[other].read(sides[other].number < at[other])
        # seen rows settled for all that this side still holds need not be met again
        seen = not_covered(seen, sides[other].side, covered(sides[other].side, run.marks, layer.top), run.counter)
        at[turn] += 1
        m.rows_scanned += layer.rows
        if at[other]:
            found, n, joined = run.reduce(run.join(new, seen) if turn == "l" else run.join(seen, new))
            m.join_rows += joined
            run.add(found, n)
        m.rounds.append({"side": turn, "top": layer.top, "rows": layer.rows})
        if at["l"] and at["r"] and len(run.marks):
            # the two rests first, which the driver can judge; then whether any seen row has something to win with the rest of the other side
            _, scaled, bound = run.marks.side("l")
            both_open = at["l"] < len(layers["l"]) and at["r"] < len(layers["r"])
            ended = not both_open or ((scaled > top("l")).all(axis=1) & (bound > top("r"))).any()
            for k, o in (("l", "r"), ("r", "l")):
                if ended and at[o] < len(layers[o]):
                    ended = not_covered(sides[k].read(sides[k].number < at[k]), sides[k].side, covered(sides[k].side, run.marks, top(o)), run.counter).isEmpty()
            if ended:
                break
        turn = other
    if len(run.found) > 1:
        whole = cut(sky(reduce(lambda a, b: a.unionByName(b), run.found), run.codes, run.counter), "pj-whole")
        run.found = [whole]
    run.n_found = sum(x.count() for x in run.found)
    run.close(began)
    return run.result()


def iterative_join(spec: Spec, max_passes: int = 4, metrics: Metrics | None = None) -> DataFrame:
    """Several passes over shrinking sides, after each row's rivals of the same key are out.

    A pass takes the rows that win in what is left of their own table and joins them with all that is left of the other;
    what no kept row dominates is kept. Then the winners leave, and so do rows that a kept row reaches while its other
    part reaches the best values left over there. Passes go on while the sides shrink by a tenth or more, `max_passes`
    at most; then what is left is joined at once.
    """
    if not spec.left_prefs or not spec.right_prefs:
        return one_sided_preferences(spec)
    m = metrics if metrics is not None else Metrics()
    m.method, began = m.method or "iterative", time.time()
    counter = spec.spark.sparkContext.accumulator(0)
    sides, raws = [], []
    for k, (df, prefs, tag) in enumerate(((spec.left, spec.left_prefs, "l"), (spec.right, spec.right_prefs, "r"))):
        other, other_key = (spec.right, 1) if k == 0 else (spec.left, 0)
        own, raw = coded(df, prefs, spec.nulls, tag)
        keys = other.select(*[F.col(p[other_key]).alias(f"_k{i}") for i, p in enumerate(spec.on)]).distinct()
        own = own.join(keys, reduce(lambda a, b: a & b, [F.col(p[k]) == F.col(f"_k{i}") for i, p in enumerate(spec.on)]), "left_semi")
        sides.append(cut(by_group(own, raw, [p[k] for p in spec.on], counter=counter), f"pj-{tag}"))
        raws.append(raw)
    codes = raws[0] + raws[1]
    kept: DataFrame | None = None
    sizes = [s.count() for s in sides]
    while all(sizes):
        last = len(m.rounds) >= max_passes
        best = sides if last else [cut(sky(s, raw, counter), "pj-best") for s, raw in zip(sides, raws)]
        seen = Observation()
        if last:
            new, rest = spec.joined(*sides), [s.limit(0) for s in sides]
        else:
            points = [_few(b, raw) for b, raw in zip(best, raws)]
            rest = [_without(s, raw, p) for s, raw, p in zip(sides, raws, points)]
            new = spec.joined(best[0], sides[1]).unionByName(spec.joined(rest[0], best[1]))
        new = new.observe(seen, F.count(F.lit(1)).alias("n"))
        new = cut(sky(new if kept is None else new.unionByName(kept), codes, counter), "pj-kept")
        m.rows_scanned += sum(sizes)
        m.join_rows += seen.get["n"]
        m.rounds.append({"left": sizes[0], "right": sizes[1], "kept": (n := new.count())})
        kept = new
        if last:
            break
        marks = _numbers(kept.orderBy(*[F.desc(c) for c in codes]).limit(MAX_POINTS) if n > MAX_POINTS else kept, codes)
        rest = [cut(r, "pj-rest") for r in rest]
        tops = [rest[k].agg(*[F.max(c) for c in raw]).first() for k, raw in enumerate(raws)]
        d, before = len(raws[0]), sum(sizes)
        parts = [marks[:, :d], marks[:, d:]]
        for k in (0, 1):
            top = tops[1 - k]
            if top[0] is not None and len(marks):
                above = (parts[1 - k] >= np.array(top, float)).all(axis=1) & (parts[1 - k] > np.array(top, float)).any(axis=1)
                rest[k] = cut(_reached(rest[k], raws[k], parts[k][above], counter), "pj-rest")
        sides, sizes = rest, [r.count() for r in rest]
        if sum(sizes) > 0.9 * before:
            max_passes = len(m.rounds)
    none = spec.joined(sides[0].limit(0), sides[1].limit(0))
    out = cut((none if kept is None else kept).select(*spec.columns), "pj-iterative")
    m.point_checks, m.run_s, m.result_rows = counter.value, time.time() - began, out.count()
    return out


def _few(df: DataFrame, codes: list[str]) -> DataFrame:
    """The distinct vectors of df under other names."""
    return df.select(*[F.col(c).alias(f"_b{i}") for i, c in enumerate(codes)]).distinct()


def _without(df: DataFrame, codes: list[str], points: DataFrame) -> DataFrame:
    """Rows of df whose vector is none of the points."""
    return df.join(points, reduce(lambda a, b: a & b, [F.col(c) == F.col(f"_b{i}") for i, c in enumerate(codes)]), "left_anti")


def _reached(df: DataFrame, raw: list[str], points: np.ndarray, counter) -> DataFrame:
    """Rows that no point reaches in every attribute."""
    return not_covered(df, Side(df, raw, "", 1, 1), points, counter)


def preference_pruned_join(spec: Spec, metrics: Metrics | None = None) -> DataFrame:
    """Rows are pruned inside each key, keys by the boxes of their rows; what is left is joined and reduced."""
    if not spec.left_prefs or not spec.right_prefs:
        return one_sided_preferences(spec)
    m = metrics if metrics is not None else Metrics()
    m.method, began = m.method or "preference_pruned", time.time()
    counter = spec.spark.sparkContext.accumulator(0)
    sides, boxes, codes = [], [], []
    for k, (df, prefs, tag) in enumerate(((spec.left, spec.left_prefs, "l"), (spec.right, spec.right_prefs, "r"))):
        own, raw = coded(df, prefs, spec.nulls, tag)
        m.rows_scanned += own.count()
        keys = [p[k] for p in spec.on]
        own = cut(by_group(own, raw, keys, counter=counter), f"pj-{tag}")
        boxes.append(own.groupBy(*[F.col(c).alias(f"_k{i}") for i, c in enumerate(keys)]).agg(*[f(c).alias(f"{c}{n}") for c in raw for f, n in ((F.min, "lo"), (F.max, "hi"))]))
        sides.append(own)
        codes += raw
    key = [f"_k{i}" for i in range(len(spec.on))]
    box = cut(boxes[0].join(boxes[1], key), "pj-boxes")
    # a key whose upper corner a lower corner of another beats has no result
    lows = cut(sky(box.select(*[F.col(f"{c}lo").alias(c) for c in codes]), codes, counter), "pj-lows")
    low = vectors(lows, codes) if lows.count() <= MAX_POINTS else seed_points(lows, codes, MAX_POINTS)
    uppers = box.select(*key, *[F.col(f"{c}hi").alias(c) for c in codes])
    live = without_beaten(uppers, codes, low, counter).select(*key)
    kept = []
    for k, own in enumerate(sides):
        kept.append(own.join(live, reduce(lambda a, b: a & b, [F.col(p[k]) == F.col(f"_k{i}") for i, p in enumerate(spec.on)]), "left_semi"))
    seen = Observation()
    pairs = spec.joined(*kept).observe(seen, F.count(F.lit(1)).alias("n"))
    out = cut(sky(pairs, codes, counter).select(*spec.columns), "pj-pruned")
    m.join_rows, m.point_checks, m.run_s, m.result_rows = seen.get["n"], counter.value, time.time() - began, out.count()
    return out


def sure_results(spec: Spec) -> DataFrame:
    """Pairs of rows that win in their own tables: all are results, and a lower bound of the answer."""
    left, lc = coded(spec.left, spec.left_prefs, spec.nulls, "l")
    right, rc = coded(spec.right, spec.right_prefs, spec.nulls, "r")
    return spec.joined(sky(left, lc), sky(right, rc)).select(*spec.columns)


__all__ = ["join_then_skyline", "naive_sql", "sort_first_join", "iterative_join", "preference_pruned_join", "sure_results", "dominates", "encode_side"]
