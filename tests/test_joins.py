"""Every method against the definition."""

import random

import pytest
from pyspark.sql import functions as F

from paretojoin.operators import paretojoins as P
from paretojoin.plans.api import METHODS, choose_method, compare_exact, explain, explain_cost, measure, pareto_join, pareto_join_many, pareto_sql, report, run_spec
from paretojoin.plans.shared import Metrics
from paretojoin.plans.spec import Pref, Spec
from paretojoin.sources.datagen import antidiagonal, synthetic


def brute(left, right, signs_l, signs_r):
    joined = [a + b for a in left for b in right if a[1] is not None and a[1] == b[1]]
    values = [[s * v for s, v in zip(signs_l, x[2 : 2 + len(signs_l)])] + [s * v for s, v in zip(signs_r, x[4 + len(signs_l) :])] for x in joined]
    beats = lambda q, p: all(a >= b for a, b in zip(q, p)) and any(a > b for a, b in zip(q, p))
    return sorted(x for x, v in zip(joined, values) if not any(beats(q, v) for q in values))


def sides(spark, seed, n, keys, m, dl, dr):
    rnd = random.Random(seed)
    make = lambda d: [(i, rnd.randrange(keys), *[float(rnd.randint(0, m)) for _ in range(d)]) for i in range(n)]
    a, b = make(dl), make(dr)
    frame = lambda rows, t, d: spark.createDataFrame(rows, f"{t}id long, {t}k long, " + ", ".join(f"{t}{i} double" for i in range(d))).repartition(3)
    return a, b, frame(a, "l", dl), frame(b, "r", dr)


SHAPES = [(0, 40, 3, 7, 2, 2), (1, 40, 1, 7, 2, 1), (2, 60, 10, 1000, 1, 2)]
OPTIONS = {
    **{m: (m, {}) for m in ("oneshot", "join_then_skyline", "naive_sql", "iterative", "preference_pruned")},
    "onesided": ("onesided", {"first": 5}),
    "onesided_exact_trie": ("onesided", {"layering": "exact", "bookkeeping": "trie", "merge": "local"}),
    "onesided_lazy": ("onesided", {"first": 7, "refresh": "on_change"}),
    "onesided_right": ("onesided", {"first": 7, "outer": "right", "corner": "grid"}),
    "twosided": ("twosided", {"first": 5}),
    "twosided_independent": ("twosided", {"first": 5, "stop": "independent", "cross_mark": True, "corner": "grid"}),
    "round_robin": ("sort_first_round_robin", {"block": 12}),
    "adaptive": ("sort_first_adaptive", {"block": 12}),
    "oneshot_grouped": ("oneshot", {"group": "always", "probe_rows": 4}),
}


@pytest.mark.parametrize("name", OPTIONS)
@pytest.mark.parametrize("shape", SHAPES[:1])
def test_methods_on_ties(spark, name, shape):
    a, b, left, right = sides(spark, *shape)
    dl, dr = shape[4:]
    spec = Spec(left, right, [("lk", "rk")], [f"l{i}" for i in range(dl)], [f"r{i}" for i in range(dr)])
    method, opts = OPTIONS[name]
    assert sorted(tuple(r) for r in run_spec(spec, method, **opts).collect()) == brute(a, b, [1] * dl, [1] * dr)


@pytest.mark.parametrize("scaling", ["none", "quantile"])
@pytest.mark.parametrize("method", ["onesided", "twosided", "oneshot"])
def test_scalings_and_directions(spark, method, scaling):
    a, b, left, right = sides(spark, 5, 50, 4, 20, 2, 2)
    spec = Spec(left, right, [("lk", "rk")], [("l0", "MIN"), "l1"], ["r0", ("r1", "MIN")], scaling=scaling)
    opts = {"first": 6} if method != "oneshot" else {}
    assert sorted(tuple(r) for r in run_spec(spec, method, **opts).collect()) == brute(a, b, [-1, 1], [1, -1])


def test_all_results_and_early_stop(spark):
    spec = Spec(antidiagonal(spark, 20, "l"), antidiagonal(spark, 20, "r"), [("l_key", "r_key")], ["l0", "l1"], ["r0", "r1"])
    for m in ("twosided", "oneshot"):
        assert run_spec(spec, m).count() == 400
    strong = spark.createDataFrame([(0, 0, 100.0, 100.0)], "l_id long, l_key long, l0 double, l1 double")
    weak = spark.range(1, 400).select(F.col("id").alias("l_id"), (F.col("id") % 5).alias("l_key"), (F.col("id") % 17).cast("double").alias("l0"), (F.col("id") % 13).cast("double").alias("l1"))
    left = strong.unionByName(weak)
    right = left.withColumnsRenamed({c: c.replace("l", "r", 1) for c in left.columns}).withColumnRenamed("r_key", "r_key")
    spec, m = Spec(left, right, [("l_key", "r_key")], ["l0", "l1"], ["r0", "r1"]), Metrics()
    out = P.twosided_join(spec, first=10, metrics=m)
    assert out.count() == 1 and m.rows_scanned < 100 and any(r.get("stopped") for r in m.rounds)


def test_nulls(spark):
    left = spark.createDataFrame([(1, 1, 5.0), (2, None, 9.0), (3, 1, None), (4, 1, float("nan"))], "lid long, lk long, x double")
    right = spark.createDataFrame([(1, 1, 1.0), (2, None, 9.0)], "rid long, rk long, y double")
    for m in ("join_then_skyline", "onesided", "oneshot"):
        assert [r.lid for r in pareto_join(left, right, [("lk", "rk")], ["x"], ["y"], m).collect()] == [1]
        assert [r.lid for r in pareto_join(left, right, [("lk", "rk")], ["x"], ["y"], m, nulls="worst").collect()] == [1]


def test_one_sided_preferences_and_many_keys(spark):
    left = spark.createDataFrame([(1, 1, 1, 5.0), (2, 1, 2, 9.0), (3, 2, 2, 7.0)], "lid long, a long, b long, x double")
    right = spark.createDataFrame([(1, 1, 1, 1.0), (2, 2, 2, 3.0), (3, 2, 2, 4.0)], "rid long, c long, d long, y double")
    on = [("a", "c"), ("b", "d")]
    assert {(r.lid, r.rid) for r in pareto_join(left, right, on, ["x"], []).collect()} == {(3, 2), (3, 3)}
    assert {(r.lid, r.rid) for r in pareto_join(left, right, on, [], ["y"]).collect()} == {(3, 3)}
    assert {(r.lid, r.rid) for r in pareto_join(left, right, on, ["x"], ["y"], "twosided").collect()} == {(3, 3)}
    third = spark.createDataFrame([(1, 1, 2.0), (2, 3, 1.0)], "tid long, e long, z double")
    got = pareto_join_many([left, right, third], [on, [("rid", "e")]], [["x"], ["y"], ["z"]]).select("lid", "rid", "tid").collect()
    assert {tuple(r) for r in got} == {(1, 1, 1), (3, 3, 2)}


def test_nothing_joins_and_empty(spark):
    left = spark.createDataFrame([(1, 1, 5.0)], "lid long, lk long, x double")
    right = spark.createDataFrame([(1, 2, 1.0)], "rid long, rk long, y double")
    for m in METHODS:
        assert run_spec(Spec(left, right, [("lk", "rk")], ["x"], ["y"]), m).count() == 0
    for m in ("onesided", "twosided", "oneshot", "join_then_skyline"):
        assert run_spec(Spec(left.limit(0), right, [("lk", "rk")], ["x"], ["y"]), m).count() == 0


def test_restaurants(spark):
    spark.createDataFrame([("north", 5, "a"), ("south", 4, "b"), ("west", 5, "c"), ("east", 3, "d"), ("alone", 9, "e"), ("hill", 4, "f")], "name string, rating int, location string").createOrReplaceTempView("ratings")
    spark.createDataFrame([("north", 9, 22), ("south", 9, 23), ("west", 8, 22), ("east", 8, 23), ("hill", 7, 24)], "place string, opening int, closing int").createOrReplaceTempView("hours")
    got = pareto_sql(spark, "PARETO JOIN ratings r BY name, hours h BY place PREFER r.rating MAX, h.closing MAX")
    assert {r.name for r in got.collect()} == {"north", "west", "hill"}


def test_cost_falls_with_depth_and_iter_is_final(spark):
    n = 4000
    sides_ = [synthetic(spark, n, 2, "independent", 5.0, side=s).cache() for s in "lr"]
    spec = lambda: Spec(sides_[0], sides_[1], [("l_key", "r_key")], ["l0", "l1"], ["r0", "r1"])
    shallow, deep = measure(spec(), "onesided", depth=1, first=100), measure(spec(), "onesided", depth=8, first=100)
    assert deep.join_rows < shallow.join_rows and deep.rows_scanned == shallow.rows_scanned == n
    both = measure(spec(), "twosided", depth=8, first=100)
    assert both.rows_scanned < n and both.result_rows == deep.result_rows
    plain = measure(spec(), "join_then_skyline")
    rows = {r["method"]: r for r in report([plain, deep, both])}
    assert rows["onesided"]["pruned"] > 0.5 and rows["twosided"]["pruned"] > 0.5 and rows["join_then_skyline"]["pruned"] == 0
    full = run_spec(spec(), "join_then_skyline")
    seen = 0
    for part in P.iter_twosided(spec(), first=200):
        assert compare_exact(full, part)[0] == 0  # what a round gives is in the answer
        seen += part.count()
    assert seen == full.count()


def test_choice_and_plan(spark):
    a, b, left, right = sides(spark, *SHAPES[0])
    spec = Spec(left, right, [("lk", "rk")], ["l0"], ["r0"])
    assert choose_method(spec) == "join_then_skyline" and choose_method(spec, 10**9) == "oneshot"
    assert explain_cost(spec.joined())["nested_loops"] == 0
    text = explain(spec)
    assert "join_then_skyline" in text and "CartesianProduct" not in text
    with pytest.raises(ValueError):
        run_spec(spec, "nope")


def test_oneshot_compares_equal_vectors_once(spark):
    """Copies under other keys: few vectors on a side, so the skyline is that of distinct vectors, and copies cost no comparisons."""
    rnd = random.Random(5)
    left = [(i, i, float(x), 40.0 - x + rnd.randint(0, 3)) for i in range(40) for x in [rnd.randint(0, 40)]]
    right = [(i, rnd.randrange(40), float(x), 3.0 - x) for i in range(1_200) for x in [rnd.randint(0, 3)]]
    checks = []
    for copies in (1, 8):
        a = spark.createDataFrame([(i + 40 * c, k + 40 * c, x, y) for c in range(copies) for i, k, x, y in left], "lid long, lk long, l0 double, l1 double").repartition(4)
        b = spark.createDataFrame([(i + 1_200 * c, k + 40 * c, x, y) for c in range(copies) for i, k, x, y in right], "rid long, rk long, r0 double, r1 double").repartition(4)
        spec, m = Spec(a, b, [("lk", "rk")], ["l0", "l1"], ["r0", "r1"]), Metrics()
        got = run_spec(spec, "oneshot", many=0, skip_share=0.0, metrics=m)
        assert compare_exact(got, run_spec(spec, "join_then_skyline")) == (0, 0)
        assert m.join_rows == 1_200 * copies and m.result_rows == got.count() > 100 * copies
        before = Metrics()
        run_spec(spec, "oneshot", skip_share=0.0, metrics=before)
        checks.append((m.point_checks, before.point_checks))
    assert checks[1][0] < checks[1][1]
