"""Registered queries against their DuckDB twins, and the streams."""

import math

import duckdb
import pytest

import __spark_entry__ as entry

from paretojoin import workloads

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
SLOW = ("pj_mixed_min_max_", "pj_part_supply_", "pj_part_line_", "pj_customer_orders_", "pj_independent_")
#: The compared methods run on these workloads here, on all of them in the driver's run.
SOME = ("pj_embed_d3_", "pj_nation_accounts_", "pj_doc_labels_")
PLAIN = [q for q in workloads.ORACLES if not q.startswith(SLOW) and (q.startswith(SOME) or not q.endswith(("_osl", "_tsl", "_sfb_rr", "_sfb_ap")))]


def rows(columns, records):
    def norm(v):
        return ("nan" if math.isnan(v) else round(v, 9)) if isinstance(v, float) else float(v) if isinstance(v, (int, bool)) else v

    at = [columns.index(c) for c in sorted(columns)]
    return sorted(repr(tuple(norm(r[i]) for i in at)) for r in records)


@pytest.fixture(scope="module")
def duck(sf):
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    return c


@pytest.mark.parametrize("name", PLAIN + ["pj_part_supply_tsl", "pj_mixed_min_max_oneshot", "pj_part_line_tsl_trie", "pj_part_line_osl_bucketed"])
def test_twin(spark, sf, duck, name):
    df = workloads.QUERIES[name](spark, sf)
    want = duck.execute(workloads.ORACLES[name])
    cols = [d[0] for d in want.description]
    assert sorted(cols) == sorted(df.columns)
    assert rows(df.columns, df.collect()) == rows(cols, want.fetchall())


def test_entry(spark):
    assert entry.entry(spark).count() == 65
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_running_skyline(spark, tmp_path):
    from paretojoin.streaming.streams import RunningSkyline

    sink = RunningSkyline(str(tmp_path / "state"), ["a", "b"], ["g"])
    frame = lambda data: spark.createDataFrame(data, "g long, a double, b double")
    sink(frame([(1, 1.0, 5.0), (1, 0.0, 4.0), (2, 1.0, 1.0)]), 0)
    sink(frame([(1, 2.0, 5.0), (2, 0.0, 2.0)]), 1)
    assert sorted(tuple(r) for r in sink.state(spark).collect()) == [(1, 2.0, 5.0), (2, 0.0, 2.0), (2, 1.0, 1.0)]
    # a restarted stream: another object over the same folder, the last batch run again
    again = RunningSkyline(str(tmp_path / "state"), ["a", "b"], ["g"])
    again(frame([(1, 2.0, 5.0), (2, 0.0, 2.0)]), 1)
    again(frame([(1, 0.0, 6.0), (2, 0.0, 0.0)]), 2)
    assert sorted(tuple(r) for r in again.state(spark).collect()) == [(1, 0.0, 6.0), (1, 2.0, 5.0), (2, 0.0, 2.0), (2, 1.0, 1.0)]


def test_sources_and_sinks(spark, sf, tmp_path):
    from paretojoin.sources import tables as T
    from paretojoin.sources.datagen import SyntheticSource

    s = T.table(spark, sf, "supplier", "s_suppkey", "s_nationkey", "s_acctbal")
    schema = "s_suppkey long, s_nationkey int, s_acctbal double"
    for kind in ("csv", "json", "orc", "parquet"):
        s.write.mode("overwrite").format(kind).save(str(tmp_path / kind))
        back = T.typed(spark, kind, str(tmp_path / kind), schema)
        assert back.exceptAll(s).count() == 0 and back.count() == s.count()
    T.write_clustered(s, str(tmp_path / "clustered"), ["s_nationkey"], ["s_suppkey"], files=2)
    assert T.storage_report(spark, str(tmp_path / "clustered"))["bytes"] > 0
    sizes = T.index_sizes(s.withColumn("z", s.s_suppkey * 7), "s_suppkey", "z", str(tmp_path / "index"))
    assert sizes["key_z"] > sizes["key"]
    spark.dataSource.register(SyntheticSource)
    g = spark.read.format("pareto_synthetic").option("n", 2500).option("d", 3).load()
    assert g.columns == ["id", "k", "a1", "a2", "a3"] and g.select("id").distinct().count() == 2500
    assert g.where("a1 < 0 or a1 >= 1 or k < 0 or k >= 250").count() == 0


def test_plans(spark, sf):
    from paretojoin.sources.tables import table

    plan = table(spark, sf, "supplier", "s_suppkey", "s_acctbal").where("s_acctbal > 0")._jdf.queryExecution().toString()
    assert "PushedFilters: [IsNotNull(s_acctbal)" in plan and "s_name" not in plan.split("ReadSchema")[1]
    for q in ("range_join_bands", "interval_join_clicks", "asof_join_views"):
        plan = workloads.QUERIES[q](spark, sf)._jdf.queryExecution().toString()
        assert "CartesianProduct" not in plan and "BroadcastNestedLoopJoin" not in plan


def test_asof_join_splits_keys(spark):
    import random

    from paretojoin.operators.relational import asof_join

    rnd = random.Random(3)
    stamp = lambda: rnd.choice([rnd.randrange(0, 2_000_000), rnd.randrange(0, 50)])
    left = [(i, rnd.choice([0, 0, 0, 1, None]), stamp()) for i in range(300)]
    right = [(rnd.choice([0, 0, 1, 2, None]), stamp(), rnd.choice([None, rnd.randrange(100)])) for _ in range(200)]
    ts = lambda c: f"CAST({c} AS TIMESTAMP)"
    a = spark.createDataFrame(left, "i long, k long, t long").selectExpr("i", "k", f"{ts('t')} AS t")
    b = spark.createDataFrame(right, "k long, t long, v long").selectExpr("k", f"{ts('t')} AS t", "v")
    for seconds in (10, 86_400, 10**9):
        got = {r.i: r.last for r in asof_join(a, b, "k", "t", "v", "last", seconds).collect()}
        assert got == {i: max(((t, v) for kk, t, v in right if kk == k and t <= at and v is not None), default=(0, None))[1] if k is not None else None for i, k, at in left}


def test_sweeps_show_what_is_published(spark, sf):
    """Small sizes: equal answers of all methods, fewer checks and joined rows with depth, all of the outer side read by the one-sided join alone."""
    rows = [r.asDict() for r in workloads.sweep_depth(spark, sf, 4_000, (1, 4, 8)).collect()]
    one, two = ([r for r in rows if r["method"] == m] for m in ("onesided", "twosided"))
    assert len({r["result_rows"] for r in rows}) == 1
    assert one[0]["join_rows"] > one[-1]["join_rows"] and {r["rows_scanned"] for r in one} == {4_000}
    assert two[-1]["join_rows"] <= two[0]["join_rows"] and all(r["rows_scanned"] <= 8_000 for r in two)
    rows = [r.asDict() for r in workloads.sweep_distribution(spark, sf, 2_000).collect()]
    assert len(rows) == 9 and all(len({r["result_rows"] for r in rows if r["dist"] == d}) == 1 for d in ("correlated", "independent", "anticorrelated"))
    found = {d: next(r["result_rows"] for r in rows if r["dist"] == d) for d in ("correlated", "independent", "anticorrelated")}
    assert found["correlated"] < found["independent"] < found["anticorrelated"]
    assert all(r["shuffle_bytes"] >= 0 and r["run_s"] > 0 for r in rows)
    lines = spark.read.parquet(f"{sf}/lineitem.parquet").count()
    measured = [r.asDict() for r in workloads.bound_memory(spark, sf).collect()]
    assert max(r["right_rows"] for r in measured) == lines and len({r["right_rows"] for r in measured}) == 3
    memory = [r for r in measured if r["right_rows"] == lines]
    own = {(r["method"], r["depth"]): r["nodes"] for r in memory}
    assert own["onesided", 10] > own["onesided", 2] and all(own["twosided", k] > own["onesided", k] for k in (2, 6, 10))
    sizes = workloads.index_size(spark, sf).first()
    assert sizes.n == lines
    assert 1.5 < sizes.key_z_bytes / sizes.key_bytes < 4


def test_late_rows_are_dropped(spark, sf, tmp_path):
    import datetime as dt

    from paretojoin.streaming.streams import tumbling

    day = lambda n, h=0: dt.datetime(2024, 1, n, h)
    src = tmp_path / "in"
    schema = "event_id long, ts timestamp, event_type string"
    src.mkdir()
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(str(src))
    q = None
    for batch in ([(1, day(1), "x")], [(2, day(9), "x")], [(3, day(1, 5), "x")], [(4, day(20), "x")], [(5, day(21), "x")]):
        spark.createDataFrame(batch, schema).coalesce(1).write.mode("append").parquet(str(src))
        q = q or tumbling(stream).writeStream.format("memory").queryName("late_rows").outputMode("append").start()
        q.processAllAvailable()
    q.stop()
    got = {(r.start_s, r.n) for r in spark.table("late_rows").collect()}
    seconds = lambda d: int(d.replace(tzinfo=dt.timezone.utc).timestamp())
    assert {(seconds(day(1)), 1), (seconds(day(9)), 1)} <= got  # the third row came after its window had closed


def test_drained_streams_stay_off_the_driver(spark, sf):
    """What a drained stream gives is read from the shared folder; no rows stand in a table of the driver."""
    from paretojoin.plans.shared import shared_dir
    from paretojoin.streaming import streams

    for q in ("stream_dedup", "stream_session"):
        got = workloads.QUERIES[q](spark, sf)
        files = got.inputFiles()
        assert files and all(shared_dir(spark).removeprefix("file://") in f for f in files)
        assert "LocalTableScan" not in got._jdf.queryExecution().executedPlan().toString()
    none = streams.read_events(spark, sf).where("event_id < 0").withColumn("ts", workloads.F.to_timestamp("ts"))
    assert streams.drained(streams.sessions(none), "pj_none").count() == 0 == streams.drained(streams.distinct_events(none), "pj_none", "append").count()


def test_regions_come_from_the_tables(spark, sf):
    for q in ("region_corners_table", "udtf_prefixes"):
        files = {f.rsplit("/", 1)[1] for f in workloads.QUERIES[q](spark, sf).inputFiles()}
        assert files == {"lineitem.parquet", "part.parquet"}


def test_sessions_of_a_table_of_many_files(spark, sf, tmp_path):
    """Files in no order of time lose no session."""
    events = spark.read.parquet(f"{sf}/events.parquet")
    for day in ("2024-01-20", "2024-01-10", "2024-01-01"):
        end = {"2024-01-20": "2024-02-20", "2024-01-10": "2024-01-20", "2024-01-01": "2024-01-10"}[day]
        events.where(f"ts >= '{day}' AND ts < '{end}'").coalesce(1).write.mode("append").parquet(str(tmp_path / "events.parquet"))
    key = lambda d: sorted(tuple(r) for r in workloads.QUERIES["stream_session"](spark, d).select("start_us", "user_id", "n").collect())
    assert key(str(tmp_path)) == key(sf)
