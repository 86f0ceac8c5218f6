"""Prints one JSON line: seconds of the headline queries at $BENCH_SF_DIR, and of the published sizes on synthetic sides.

Queries are timed whole. Synthetic points are timed as published: sorted, indexed inputs are prepared before (their
seconds stand under "prepare"), and times are means of $BENCH_RUNS runs, of one run at a million rows.
"""

from __future__ import annotations

import json
import os
import sys
import time

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
QUERIES = [
    *[f"pj_part_supply_{v}" for v in ("osl", "tsl", "oneshot", "sfb_rr", "sfb_ap", "iterative", "prefpruned", "naive")],
    *[f"pj_customer_orders_{v}" for v in ("osl", "tsl", "oneshot", "sfb_rr", "sfb_ap")],
    *[f"pj_customer_split_{v}" for v in ("osl", "tsl", "sfb_rr", "sfb_ap")],
    *[f"pj_{w}" for w in ("part_supply", "part_line", "customer_split", "customer_orders", "embed_d2", "embed_d3", "embed_d4", "nation_accounts", "mixed_min_max", "correlated", "sparse_rate", "doc_labels")],
    "single_skyline_4d",
    "group_skyline",
    "range_join_bands",
    "asof_join_views",
]
#: Rows of a side, method: independent attributes, d = 2, rate 10, the published depth 5; the published sizes.
SYNTHETIC = [(n, m) for n in (10_000, 100_000, 1_000_000) for m in ("onesided", "twosided", "sort_first_round_robin", "sort_first_adaptive", "oneshot", "join_then_skyline")]
#: Runs of each synthetic point; their mean counts. The published figures are means of five.
RUNS = int(os.environ.get("BENCH_RUNS", "3"))


def main() -> None:
    from pyspark.sql import SparkSession

    from paretojoin.plans import shared
    from paretojoin.plans.api import measure
    from paretojoin.plans.spec import Spec
    from paretojoin.sources.datagen import synthetic
    from paretojoin.workloads import QUERIES as registered

    spark = (
        SparkSession.builder.master(f"local[{CPUS}]")
        .config("spark.driver.memory", "16g")
        .config("spark.sql.shuffle.partitions", CPUS)
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    registered["pj_sparse_rate"](spark, SF_DIR).count()  # starts the workers
    took: dict[str, float] = {}
    prepared: dict[str, float] = {}

    def run(name: str, fn) -> None:
        t = time.time()
        fn().write.format("noop").mode("overwrite").save()
        took[name] = round(time.time() - t, 3)
        print(name, took[name], file=sys.stderr, flush=True)

    for q in QUERIES:
        run(q, lambda q=q: registered[q](spark, SF_DIR))
    base = f"/tmp/pj-bench-{os.getpid()}"
    for n in sorted({n for n, _ in SYNTHETIC}):
        for side in "lr":  # written before timing, as published times leave sorting and indexing out
            synthetic(spark, n, 2, "independent", 10.0, side=side).write.mode("overwrite").parquet(f"{base}/{n}{side}")
        for m in [m for k, m in SYNTHETIC if k == n]:
            left, right = (spark.read.parquet(f"{base}/{n}{side}") for side in "lr")
            name, depth = f"synthetic_{n}_{m}", {"depth": 5} if m in ("onesided", "twosided", "oneshot") else {}
            got = measure(Spec(left, right, [("l_key", "r_key")], ["l0", "l1"], ["r0", "r1"]), m, runs=RUNS if n < 1_000_000 else 1, **depth)
            took[name], prepared[name] = round(got.run_s, 3), round(got.prepare_s, 3)
            print(name, took[name], prepared[name], file=sys.stderr, flush=True)
            shared.clear(spark)
    import shutil

    shutil.rmtree(base, ignore_errors=True)
    sf = os.path.basename(SF_DIR.rstrip("/")).removeprefix("sf")
    print(json.dumps({"metric": "total_time", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "prepare": prepared, "runs": RUNS, "sf": float(sf) if sf.replace(".", "").isdigit() else sf}))


if __name__ == "__main__":
    main()
