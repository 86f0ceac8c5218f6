"""Worked examples and invariants of the parts."""

import itertools
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from paretojoin.functions import encode as E
from paretojoin.operators.bounds import BoundTrie, Marks, Regions, flat_bounds, live_regions, reduce_marks
from paretojoin.operators.layers import assign_layers, layer_list
from paretojoin.operators.skyline import beaten, sky_mask
from paretojoin.plans.spec import Pref, Spec, parse_query, rank_of
from paretojoin.sources.datagen import synthetic


def test_z_example():
    z = E.z_of([2, 3], 3)
    assert z == 0b001101
    assert E.corners_of(z, 6, 2, 3) == ([2, 3], [2, 3])
    assert E.corners_of(0, 2, 2, 3) == ([0, 0], [3, 3])


def test_z_columns_round_trip(spark):
    rows = [(x, y, w) for x in range(8) for y in range(8) for w in (0, 3, 7)]
    df = spark.createDataFrame(rows, "x long, y long, w long")
    z = E.zcode([F.col("x"), F.col("y"), F.col("w")], 3)
    back = E.zdecode(F.col("z"), 3, 3)
    out = df.withColumn("z", z).select("x", "y", "w", "z", *[c.alias(f"b{i}") for i, c in enumerate(back)]).collect()
    for r in out:
        assert (r.b0, r.b1, r.b2) == (r.x, r.y, r.w)
        assert r.z == E.z_of([r.x, r.y, r.w], 3)
    assert len({r.z for r in out}) == len(rows)


def test_region_test_is_exact():
    def beats(q, p):
        return all(a >= b for a, b in zip(q, p)) and any(a > b for a, b in zip(q, p))

    for depth in range(1, 7):
        for prefix in range(1 << depth):
            lo, hi = E.corners_of(prefix, depth, 2, 3)
            cells = [c for c in itertools.product(range(8), repeat=2) if E.z_of(list(c), 3) >> (6 - depth) == prefix]
            assert min(cells) == tuple(lo) and max(cells) == tuple(hi)
            for point in itertools.product(range(8), repeat=2):
                got = [beats(point, c) for c in cells]
                outcome = E.region_test(list(point), lo, hi)
                assert outcome == ("whole" if all(got) else "maybe" if any(got) else "none")


def test_trie_example():
    t = BoundTrie(2, 3, 2)
    t.mark([6, 7], 6)
    state = {k: (n.state, n.bound) for k, n in t.nodes.items()}
    assert state == {(1, 0): ("settled", 6), (1, 1): ("partly", None), (2, 2): ("open", None), (2, 3): ("open", None)}
    assert t.live(7) == [(1, 0), (2, 2), (2, 3)]
    assert t.live(4) == [(2, 2), (2, 3)]
    t.mark([7, 6], 2)
    assert (t.nodes[2, 2].state, t.nodes[2, 2].bound) == ("settled", 2)
    assert (t.nodes[1, 0].bound, t.nodes[1, 1].state, t.nodes[2, 3].state) == (6, "partly", "open")


@pytest.mark.parametrize("seed", range(6))
def test_trie_equals_flat_bounds_and_covers(seed):
    rnd = random.Random(seed)
    for depth in (1, 2, 4, 6):
        t, marks, before = BoundTrie(2, 3, depth), [], {}
        for _ in range(8):
            point, u = [rnd.randrange(8), rnd.randrange(8)], rnd.randrange(8)
            t.mark(point, u)
            marks.append((point, u))
            for z in range(64):
                hi = E.corners_of(z >> (6 - depth), depth, 2, 3)[1]
                want = max([u for p, u in marks if E.region_test(p, hi, hi) == "whole"], default=None)
                assert t.bound_at(z) == want
                assert before.get(z) is None or want >= before[z]  # bounds only grow
                before[z] = want
            for m in range(9):
                live = t.live(m)
                cells = [z for d, p in live for z in range(p << (6 - d), (p + 1) << (6 - d))]
                assert sorted(cells) == [z for z in range(64) if before[z] is None or before[z] < m]
                printed = {z for d, p in t.live(m, minimal=False) for z in range(p << (6 - d), (p + 1) << (6 - d))}
                assert printed >= set(cells)


def test_flat_bounds_are_strict():
    side = E.Side(None, ["a", "b"], "r", 3, 2)
    regions = Regions(np.array([0, 3]), np.array([1, 1]), np.array([[5.0, 5.0], [9.0, 9.0]]), np.array([1.0, 1.0]))
    marks = Marks(np.array([[1.0, 1.0]]), np.array([[5.0, 5.0]]), np.array([[0.5, 0.7]]), np.array([[0.5, 0.5]]))
    bound, checks = flat_bounds(regions, side, marks)
    assert bound.tolist() == [0.5, -np.inf] and checks == 2
    # a row with the same largest attribute may be the mark itself: its region lives
    assert live_regions(regions, bound, 0.5) == [0, 3]
    assert live_regions(regions, bound, 0.4) == [3]


def test_reduce_marks():
    points = np.array([[1.0, 1.0], [2.0, 2.0], [0.0, 3.0]])
    assert sorted(reduce_marks(points, np.array([0.2, 0.3, 0.1]), 10).tolist()) == [1, 2]
    assert reduce_marks(points, np.array([0.2, 0.3, 0.1]), 1).tolist() == [1]


def test_kernels_against_definition():
    rnd = np.random.default_rng(0)
    for n, d, m in ((0, 2, 3), (1, 2, 3), (300, 3, 6), (2500, 2, 40), (500, 4, 1000)):
        x = rnd.integers(0, m, (n, d)).astype(float)
        want = np.array([not ((x >= r).all(axis=1) & (x > r).any(axis=1)).any() for r in x], bool).reshape(-1)
        assert (sky_mask(x)[0] == want).all()
        assert (beaten(x, x)[0] == ~want).all() if n else True
    assert sky_mask(np.array([[-np.inf, 1.0], [0.0, 1.0]]))[0].tolist() == [False, True]


def test_layers(spark):
    df = synthetic(spark, 5000, 2).withColumn("v", F.greatest("l0", "l1"))
    out = assign_layers(df, "v", "batched", first=100, growth=4)
    layers = layer_list(out, "v")
    assert sum(x.rows for x in layers) == 5000 and len(layers) >= 3
    assert all(a.bottom > b.top for a, b in zip(layers, layers[1:]))
    few = spark.createDataFrame([(1.0,), (3.0,), (3.0,), (2.0,)], "v double")
    assert sorted((r.v, r._layer) for r in assign_layers(few, "v", "exact").collect()) == [(1.0, 2), (2.0, 1), (3.0, 0), (3.0, 0)]


def test_synthetic_is_stable(spark):
    a, b = synthetic(spark, 1000, 3, "anticorrelated").repartition(7), synthetic(spark, 1000, 3, "anticorrelated")
    assert a.exceptAll(b).count() == 0
    corr = lambda dist: synthetic(spark, 4000, 2, dist).corr("l0", "l1")
    assert corr("correlated") > 0.9 and abs(corr("independent")) < 0.1 and corr("anticorrelated") < -0.6


def test_parser(spark):
    t = {"part": spark.createDataFrame([(1, 2, 3.0)], "p_partkey long, p_size int, p_price double"), "line": spark.createDataFrame([(1, 2.0)], "l_partkey long, l_quantity double")}
    s = parse_query("PARETO JOIN part p BY p_partkey, line l BY (l_partkey) PREFER p.p_size MAX, p.p_price MIN, l.l_quantity", t)
    assert s.on == [("p_partkey", "l_partkey")] and [(x.col, x.how) for x in s.left_prefs] == [("p_size", "MAX"), ("p_price", "MIN")]
    for bad in ("PARETO part", "PARETO JOIN part BY p_partkey, line BY l_partkey PREFER q.x", "PARETO JOIN part BY p_partkey, line BY l_partkey PREFER part.none", "PARETO JOIN part BY (p_partkey, p_size), line BY l_partkey PREFER part.p_size", "PARETO JOIN part BY p_partkey, nope BY l_partkey PREFER part.p_size", "PARETO JOIN part BY p_partkey, line BY l_partkey PREFER part.p_size MAX extra", "PARETO JOIN part BY p_partkey; DROP"):
        with pytest.raises(ValueError):
            parse_query(bad, t)


def test_spec_rejects(spark):
    a, b = spark.createDataFrame([(1, 2.0)], "k long, x double"), spark.createDataFrame([(1, 2.0)], "k long, x double")
    with pytest.raises(ValueError, match="both sides"):
        Spec(a, b, "k", ["x"], ["x"])
    with pytest.raises(ValueError, match="preference"):
        Spec(a, b.withColumnRenamed("x", "y"), "k", [], [])
    with pytest.raises(TypeError):
        Pref("x").code(spark.createDataFrame([("a",)], "x string").schema["x"].dataType)
    got = spark.createDataFrame([("low",), ("high",), ("?",)], "x string").select(Pref("x", fn=rank_of("low", "high")).code(None).alias("c")).collect()
    assert [r.c for r in got] == [0.0, 1.0, None]


def test_tables_are_cleared(spark):
    from paretojoin.plans import shared
    from paretojoin.sources.tables import storage_report

    df = shared.cut(spark.range(10).toDF("x"), "clear-me")
    assert df.count() == 10
    path = shared._tables[-1]
    assert storage_report(spark, path)["files"] > 0
    assert shared.clear(spark) >= 1 and not shared._tables
    with pytest.raises(Exception):  # noqa: B017  the path is gone
        storage_report(spark, path)


def test_antijoin_joins_local_skylines_in_blocks(spark):
    """Only vectors of the partitions' skylines are broadcast, a bounded number at a time."""
    from paretojoin.operators.skyline import skyline
    from paretojoin.plans.api import explain_cost

    rows = [(i, float(i), 7.0 - i) for i in range(8)] + [(100 + i, -1.0 - i % 9, 0.0 - i) for i in range(200)]
    df = spark.createDataFrame(rows, "id long, a double, b double").coalesce(1)
    out = skyline(df, ["a", "b"], "antijoin", max_points=3)
    assert sorted(r.id for r in out.collect()) == list(range(8))
    assert explain_cost(out)["nested_loops"] >= 3
    for parts in (3, 5):
        assert sorted(r.id for r in skyline(df.repartition(parts), ["a", "b"], "antijoin", max_points=3).collect()) == list(range(8))
