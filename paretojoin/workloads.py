"""Registered queries: the experiment workloads, all methods on them, and the operators around them.

A workload states its sides in SQL that Spark and DuckDB read alike; its DuckDB twin is the definition,
NOT EXISTS over the join, after rows that one of 200 strong rows beats are out (exact, as dominance is
transitive).
"""

from __future__ import annotations

import re
from dataclasses import dataclass
from functools import partial

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .functions.encode import Side, encode_side, grid_code, region_corners, region_prefix, with_layer_max, zcode
from .operators import bounds as B
from .operators.relational import asof_join, interval_join, range_join
from .operators.skyline import skyband, skyline
from .plans import shared
from .plans.api import measure, run_spec
from .plans.spec import Pref, Spec
from .sources.datagen import antidiagonal, synthetic
from .sources.tables import index_sizes, table
from .streaming import streams

Prefs = tuple[tuple[str, str], ...]

PS = "SELECT l_partkey AS ps_partkey, l_suppkey AS ps_suppkey, sum(l_quantity) AS availqty, max(l_extendedprice / l_quantity) AS supplycost FROM {lineitem} GROUP BY l_partkey, l_suppkey"
PART = "SELECT p_partkey, p_size, p_retailprice FROM {part}"
LINE = "SELECT l_orderkey, l_partkey, l_linenumber, l_quantity, l_extendedprice FROM {lineitem}"
# whole days since 1970, as a number both engines give alike
DAY = "datediff({d}, DATE '1970-01-01')", "date_diff('day', DATE '1970-01-01', CAST({d} AS DATE))"


@dataclass(frozen=True)
class Workload:
    left: str
    right: str
    on: tuple[tuple[str, str], ...]
    left_prefs: Prefs
    right_prefs: Prefs
    columns: tuple[str, ...]

    def tables(self, sql: str) -> list[str]:
        names = "region nation customer supplier part orders lineitem events documents embeddings labels".split()
        return [n for n in names if "{" + n + "}" in sql]

    def side(self, spark: SparkSession, sf_dir: str, sql: str) -> DataFrame:
        for piece in _days(sql):
            sql = sql.replace("{day " + piece + "}", f"CAST({DAY[0].format(d=piece)} AS BIGINT)")
        return spark.sql(sql, **{n: table(spark, sf_dir, n) for n in self.tables(sql)})

    def spec(self, spark: SparkSession, sf_dir: str, **k) -> Spec:
        return Spec(self.side(spark, sf_dir, self.left), self.side(spark, sf_dir, self.right), list(self.on), [Pref(*p) for p in self.left_prefs], [Pref(*p) for p in self.right_prefs], **k)

    def duck(self, sql: str) -> str:
        for piece in _days(sql):
            sql = sql.replace("{day " + piece + "}", DAY[1].format(d=piece))
        return sql.format(**{n: n for n in self.tables(sql)})

    def joined_sql(self) -> str:
        on = " AND ".join(f"l.{a} = r.{b}" for a, b in self.on)
        same = [b for a, b in self.on if a == b]
        right = "r.* EXCLUDE (" + ", ".join(same) + ")" if same else "r.*"
        return f"SELECT l.*, {right} FROM ({self.duck(self.left)}) l JOIN ({self.duck(self.right)}) r ON {on}"

    def oracle(self, columns: tuple[str, ...] | None = None) -> str:
        prefs = self.left_prefs + self.right_prefs
        codes = [(f"-CAST({c} AS DOUBLE)" if how == "MIN" else f"CAST({c} AS DOUBLE)") for c, how in prefs]
        named = ", ".join(f"{c} AS z{i}" for i, c in enumerate(codes))
        n = range(len(prefs))
        beats = " AND ".join(f"q.z{i} >= p.z{i}" for i in n) + " AND (" + " OR ".join(f"q.z{i} > p.z{i}" for i in n) + ")"
        score = " + ".join(f"(z{i} - min(z{i}) OVER ()) / nullif(max(z{i}) OVER () - min(z{i}) OVER (), 0)" for i in n)
        cols = ", ".join(columns or self.columns)
        return f"""WITH j AS (SELECT *, {named} FROM ({self.joined_sql()})),
s AS (SELECT * FROM (SELECT *, {score} AS score FROM j) ORDER BY score DESC NULLS LAST LIMIT 200),
c AS (SELECT * FROM j p WHERE NOT EXISTS (SELECT 1 FROM s q WHERE {beats}))
SELECT {cols} FROM c p WHERE NOT EXISTS (SELECT 1 FROM c q WHERE {beats})"""


def _days(sql: str) -> list[str]:
    return re.findall(r"\{day (\w+)\}", sql)


def vec(d: int) -> Workload:
    left = "SELECT vec_id, " + ", ".join(f"CAST({{item {i}}} AS DOUBLE) AS x{i}" for i in range(1, d + 1)) + " FROM {embeddings}"
    right = "SELECT vec_id AS right_id, " + ", ".join(f"CAST({{item {d + i}}} AS DOUBLE) AS y{i}" for i in range(1, d + 1)) + " FROM {embeddings}"
    names = tuple(f"x{i}" for i in range(1, d + 1)), tuple(f"y{i}" for i in range(1, d + 1))
    return Vectors(left, right, (("vec_id", "right_id"),), tuple((c, "MAX") for c in names[0]), tuple((c, "MAX") for c in names[1]), ("vec_id", *names[0], *names[1]))


class Vectors(Workload):
    """Items of an array, which Spark reads by element_at and DuckDB by list_extract."""

    def side(self, spark: SparkSession, sf_dir: str, sql: str) -> DataFrame:
        return super().side(spark, sf_dir, _items(sql, "element_at"))

    def duck(self, sql: str) -> str:
        return super().duck(_items(sql, "list_extract"))


def _items(sql: str, function: str) -> str:
    return re.sub(r"\{item (\d+)\}", rf"{function}(embedding, \1)", sql)


MAX2 = lambda a, b: ((a, "MAX"), (b, "MAX"))
ORDERS = "SELECT o_orderkey, o_custkey, o_totalprice, {day o_orderdate} AS o_day FROM {orders}"

WORKLOADS: dict[str, Workload] = {
    "part_supply": Workload(PART, PS, (("p_partkey", "ps_partkey"),), MAX2("p_size", "p_retailprice"), MAX2("availqty", "supplycost"), ("p_partkey", "ps_suppkey", "p_size", "p_retailprice", "availqty", "supplycost")),
    "part_line": Workload(PART, LINE, (("p_partkey", "l_partkey"),), MAX2("p_size", "p_retailprice"), MAX2("l_quantity", "l_extendedprice"), ("p_partkey", "l_orderkey", "l_linenumber", "p_size", "p_retailprice", "l_quantity", "l_extendedprice")),
    "customer_split": Workload(
        "SELECT o_custkey AS k, CAST(count(*) AS DOUBLE) AS n_orders, max(o_totalprice) AS max_total FROM {orders} GROUP BY o_custkey",
        "SELECT o_custkey AS k2, sum(l_quantity) AS sum_qty, max(l_extendedprice) AS max_price FROM {orders} JOIN {lineitem} ON o_orderkey = l_orderkey GROUP BY o_custkey",
        (("k", "k2"),), MAX2("n_orders", "max_total"), MAX2("sum_qty", "max_price"), ("k", "n_orders", "max_total", "sum_qty", "max_price"),
    ),
    "customer_orders": Workload("SELECT c_custkey, c_acctbal FROM {customer}", ORDERS, (("c_custkey", "o_custkey"),), (("c_acctbal", "MAX"),), MAX2("o_totalprice", "o_day"), ("c_custkey", "o_orderkey", "c_acctbal", "o_totalprice", "o_day")),
    "embed_d2": vec(2),
    "embed_d3": vec(3),
    "embed_d4": vec(4),
    "nation_accounts": Workload("SELECT c_custkey, c_nationkey, c_acctbal FROM {customer}", "SELECT s_suppkey, s_nationkey, s_acctbal FROM {supplier}", (("c_nationkey", "s_nationkey"),), (("c_acctbal", "MAX"),), (("s_acctbal", "MAX"),), ("c_custkey", "s_suppkey", "c_acctbal", "s_acctbal")),
    "mixed_min_max": Workload(ORDERS, LINE, (("o_orderkey", "l_orderkey"),), MAX2("o_totalprice", "o_day"), (("l_quantity", "MIN"), ("l_extendedprice", "MAX")), ("o_orderkey", "l_linenumber", "o_totalprice", "o_day", "l_quantity", "l_extendedprice")),
    "all_max": Workload(ORDERS, LINE, (("o_orderkey", "l_orderkey"),), MAX2("o_totalprice", "o_day"), MAX2("l_quantity", "l_extendedprice"), ("o_orderkey", "l_linenumber", "o_totalprice", "o_day", "l_quantity", "l_extendedprice")),
    "correlated": Workload("SELECT p_partkey, p_retailprice, p_retailprice * 5 + p_size AS p_both FROM {part}", "SELECT l_orderkey, l_partkey, l_linenumber, l_quantity, l_quantity * 10 + l_discount * 100 AS l_both FROM {lineitem}", (("p_partkey", "l_partkey"),), MAX2("p_retailprice", "p_both"), MAX2("l_quantity", "l_both"), ("p_partkey", "l_orderkey", "l_linenumber", "p_retailprice", "p_both", "l_quantity", "l_both")),
    "anticorrelated": Workload("SELECT p_partkey, p_retailprice, 1000 - p_retailprice + p_size / CAST(5.0 AS DOUBLE) AS p_anti FROM {part}", "SELECT l_orderkey, l_partkey, l_linenumber, l_quantity, 50 - l_quantity + l_tax * 100 AS l_anti FROM {lineitem}", (("p_partkey", "l_partkey"),), MAX2("p_retailprice", "p_anti"), MAX2("l_quantity", "l_anti"), ("p_partkey", "l_orderkey", "l_linenumber", "p_retailprice", "p_anti", "l_quantity", "l_anti")),
    "sparse_rate": Workload("SELECT c_custkey, c_acctbal FROM {customer}", ORDERS + " WHERE o_orderkey % 1000 = 0", (("c_custkey", "o_custkey"),), (("c_acctbal", "MAX"),), MAX2("o_totalprice", "o_day"), ("c_custkey", "o_orderkey", "c_acctbal", "o_totalprice", "o_day")),
    "doc_labels": Workload("SELECT doc_id, n_chars FROM {documents}", "SELECT doc_id AS label_id, quality, toxic FROM {labels}", (("doc_id", "label_id"),), (("n_chars", "MAX"),), (("quality", "MAX"), ("toxic", "MIN")), ("doc_id", "n_chars", "quality", "toxic")),
}
WORKLOADS["independent"] = WORKLOADS["part_line"]

VARIANTS = {
    "osl": ("onesided", {}),
    "tsl": ("twosided", {}),
    "oneshot": ("oneshot", {}),
    "sfb_rr": ("sort_first_round_robin", {}),
    "sfb_ap": ("sort_first_adaptive", {}),
    "iterative": ("iterative", {}),
    "prefpruned": ("preference_pruned", {}),
    "naive": ("join_then_skyline", {}),
}
ABLATIONS = {
    "osl_no_regions": ("onesided", {"regions": False}),
    "osl_no_layers": ("onesided", {"layering": "none"}),
    "osl_grid_corner": ("onesided", {"corner": "grid"}),
    "osl_trie": ("onesided", {"bookkeeping": "trie", "depth": 6}),
    "osl_local_merge": ("onesided", {"merge": "local"}),
    "osl_lazy_refresh": ("onesided", {"refresh": "on_change"}),
    "osl_right_outer": ("onesided", {"outer": "right"}),
    "tsl_no_stop": ("twosided", {"early_stop": False}),
    "tsl_independent_stop": ("twosided", {"stop": "independent"}),
    "tsl_cross_mark": ("twosided", {"cross_mark": True}),
    "tsl_trie": ("twosided", {"bookkeeping": "trie", "depth": 6}),
    "osl_bucketed": ("onesided", {"storage": "bucketed"}),
    "tsl_bucketed": ("twosided", {"storage": "bucketed"}),
    "oneshot_grouped": ("oneshot", {"group": "always"}),
}


def workload(spark: SparkSession, sf_dir: str, name: str, method: str = "auto", opts: dict | None = None) -> DataFrame:
    w = WORKLOADS[name]
    spec = w.spec(spark, sf_dir)
    return run_spec(spec, method, **(opts or {})).select(*w.columns)


QUERIES: dict = {f"pj_{n}": partial(workload, name=n) for n in WORKLOADS}
ORACLES: dict[str, str] = {f"pj_{n}": w.oracle() for n, w in WORKLOADS.items()}
#: Every method on three workloads; those that the experiments compare on all others.
FULL, COMPARED = ("part_supply", "customer_orders", "mixed_min_max"), ("osl", "tsl", "sfb_rr", "sfb_ap")
for _n in WORKLOADS:
    for _v, (_m, _o) in VARIANTS.items():
        if _n in FULL or _v in COMPARED and _n not in ("part_line", "all_max"):
            QUERIES[f"pj_{_n}_{_v}"] = partial(workload, name=_n, method=_m, opts=_o)
            ORACLES[f"pj_{_n}_{_v}"] = ORACLES[f"pj_{_n}"]
for _v, (_m, _o) in ABLATIONS.items():
    QUERIES[f"pj_part_line_{_v}"] = partial(workload, name="part_line", method=_m, opts=_o)
    ORACLES[f"pj_part_line_{_v}"] = ORACLES["pj_part_line"]
QUERIES["not_exists_skyline"] = partial(workload, name="customer_split", method="naive_sql")
ORACLES["not_exists_skyline"] = ORACLES["pj_customer_split"]


def query(oracle: str | None = None):
    def add(fn):
        QUERIES[fn.__name__] = fn
        if oracle:
            ORACLES[fn.__name__] = oracle
        return fn

    return add


# --- parts of the methods -------------------------------------------------------------------------------


@query("SELECT p_partkey, greatest((CAST(p_size AS DOUBLE) - (SELECT min(p_size) FROM part)) / (SELECT max(p_size) - min(p_size) FROM part), (p_retailprice - (SELECT min(p_retailprice) FROM part)) / (SELECT max(p_retailprice) - min(p_retailprice) FROM part)) AS layer_max FROM part")
def layer_values(spark, sf_dir):
    side = encode_side(table(spark, sf_dir, "part", "p_partkey", "p_size", "p_retailprice"), [Pref("p_size"), Pref("p_retailprice")], "l", "minmax", "drop", 4)
    return with_layer_max(side.df, ["_ln0", "_ln1"]).select("p_partkey", "layer_max")


@query("SELECT CAST(dense_rank() OVER (ORDER BY p_size DESC) - 1 AS BIGINT) AS layer, n FROM (SELECT p_size, count(*) AS n FROM part GROUP BY p_size)")
def layer_sizes(spark, sf_dir):
    from .operators.layers import assign_layers

    p = table(spark, sf_dir, "part", "p_size").withColumn("v", F.col("p_size").cast("double"))
    return assign_layers(p, "v", "exact", name="layer").groupBy(F.col("layer").cast("long").alias("layer")).agg(F.count("*").alias("n"))


def _duck_z(bits: int = 6) -> str:
    return " + ".join(f"((q >> {b}) & 1) * {1 << (2 * b + 1)} + ((s >> {b}) & 1) * {1 << (2 * b)}" for b in range(bits))


_GRID = "SELECT l_orderkey, l_partkey, l_linenumber, CAST(l_quantity AS BIGINT) AS q, CAST(p_size AS BIGINT) AS s FROM lineitem JOIN part ON l_partkey = p_partkey"


def _grid(spark, sf_dir) -> DataFrame:
    line = table(spark, sf_dir, "lineitem", "l_orderkey", "l_partkey", "l_linenumber", "l_quantity")
    part = table(spark, sf_dir, "part", "p_partkey", "p_size")
    return line.join(part, F.col("l_partkey") == F.col("p_partkey")).select("l_orderkey", "l_partkey", "l_linenumber", F.col("l_quantity").cast("long").alias("q"), F.col("p_size").cast("long").alias("s"))


@query(f"SELECT l_orderkey, l_partkey, l_linenumber, {_duck_z()} AS z FROM ({_GRID})")
def zcodes(spark, sf_dir):
    return _grid(spark, sf_dir).select("l_orderkey", "l_partkey", "l_linenumber", zcode([F.col("q"), F.col("s")], 6).alias("z"))


def _side(spark, sf_dir) -> Side:
    """The grid as an encoded side whose cells are its whole numbers."""
    g = _grid(spark, sf_dir)
    df = g.withColumns({"_r0": F.col("q").cast("double"), "_r1": F.col("s").cast("double"), "_r_max": F.greatest("q", "s").cast("double")})
    return Side(df.withColumn("_r_region", region_prefix(zcode([F.col("q"), F.col("s")], 6), 4, 2, 6)), ["_r0", "_r1"], "r", 6, 4)


@query(f"SELECT ({_duck_z()}) >> 8 AS region, count(*) AS n, CAST(max(q) AS DOUBLE) AS top_q, CAST(max(s) AS DOUBLE) AS top_s, CAST(max(greatest(q, s)) AS DOUBLE) AS layer FROM ({_GRID}) GROUP BY 1")
def region_stats(spark, sf_dir):
    return B.region_stats(_side(spark, sf_dir)).select("region", "n", F.col("top0").alias("top_q"), F.col("top1").alias("top_s"), "layer")


_REGIONS = f"SELECT DISTINCT ({_duck_z()}) >> 8 AS p FROM ({_GRID})"


def _regions(spark, sf_dir) -> DataFrame:
    """The occupied regions of the grid."""
    return _side(spark, sf_dir).df.select(F.col("_r_region").alias("id")).distinct()


@query(f"SELECT p AS region, ((p >> 3) & 1) * 32 + ((p >> 1) & 1) * 16 AS low_q, ((p >> 2) & 1) * 32 + (p & 1) * 16 AS low_s, ((p >> 3) & 1) * 32 + ((p >> 1) & 1) * 16 + 15 AS high_q, ((p >> 2) & 1) * 32 + (p & 1) * 16 + 15 AS high_s FROM ({_REGIONS})")
def region_corners_table(spark, sf_dir):
    lo, hi = region_corners(F.col("id"), 4, 2, 6)
    return _regions(spark, sf_dir).select(F.col("id").alias("region"), lo[0].alias("low_q"), lo[1].alias("low_s"), hi[0].alias("high_q"), hi[1].alias("high_s"))


_MARKS = "SELECT CAST(l_quantity AS BIGINT) AS p0, CAST(p_size AS BIGINT) AS p1, max(l_discount) AS bound FROM lineitem JOIN part ON l_partkey = p_partkey WHERE l_quantity >= 45 GROUP BY 1, 2"


@query(f"WITH r AS (SELECT ({_duck_z()}) >> 8 AS region, max(q) AS top0, max(s) AS top1 FROM ({_GRID}) GROUP BY 1), m AS ({_MARKS}) SELECT region, max(bound) AS bound FROM r LEFT JOIN m ON p0 >= top0 AND p1 >= top1 GROUP BY region")
def bound_table(spark, sf_dir):
    stats = region_stats(spark, sf_dir).select("region", F.col("top_q").alias("top0"), F.col("top_s").alias("top1"))
    line = table(spark, sf_dir, "lineitem", "l_partkey", "l_quantity", "l_discount").where("l_quantity >= 45")
    marks = line.join(table(spark, sf_dir, "part", "p_partkey", "p_size"), F.col("l_partkey") == F.col("p_partkey")).groupBy(F.col("l_quantity").cast("long").alias("p0"), F.col("p_size").cast("long").alias("p1")).agg(F.max("l_discount").alias("bound"))
    return B.bound_table(stats, marks, 2)


def _sky_sql(cols: str, source: str, codes: list[str], key: str | None = None, k: int | None = None) -> str:
    beats = " AND ".join(f"q.{c} >= p.{c}" for c in codes) + " AND (" + " OR ".join(f"q.{c} > p.{c}" for c in codes) + ")" + (f" AND q.{key} = p.{key}" if key else "")
    if k:
        return f"WITH t AS ({source}) SELECT {cols} FROM t p WHERE (SELECT count(*) FROM t q WHERE {beats}) < {k}"
    return f"WITH t AS ({source}) SELECT {cols} FROM t p WHERE NOT EXISTS (SELECT 1 FROM t q WHERE {beats})"


@query(_sky_sql("p_partkey, p_size, p_retailprice", "SELECT p_partkey, p_size, p_retailprice FROM part", ["p_size", "p_retailprice"]))
def single_skyline_2d(spark, sf_dir):
    return skyline(table(spark, sf_dir, "part", "p_partkey", "p_size", "p_retailprice"), ["p_size", "p_retailprice"], "two")


_FOUR = "SELECT o_orderkey, o_totalprice, n, qty, price FROM orders JOIN (SELECT l_orderkey, count(*) AS n, sum(l_quantity) AS qty, max(l_extendedprice) AS price FROM lineitem GROUP BY l_orderkey) ON o_orderkey = l_orderkey"


def _four(spark, sf_dir, algo: str) -> DataFrame:
    line = table(spark, sf_dir, "lineitem", "l_orderkey", "l_quantity", "l_extendedprice").groupBy("l_orderkey").agg(F.count("*").alias("n"), F.sum("l_quantity").alias("qty"), F.max("l_extendedprice").alias("price"))
    df = table(spark, sf_dir, "orders", "o_orderkey", "o_totalprice").join(line, F.col("o_orderkey") == F.col("l_orderkey")).drop("l_orderkey")
    return skyline(df, ["o_totalprice", "n", "qty", "price"], algo)


for _a in ("local_global", "presort", "grid", "zorder", "seed", "antijoin"):
    _name = "single_skyline_4d" if _a == "local_global" else f"single_skyline_4d_{_a}"
    QUERIES[_name] = partial(_four, algo=_a)
    ORACLES[_name] = _sky_sql("o_orderkey, o_totalprice, n, qty, price", _FOUR, ["o_totalprice", "n", "qty", "price"])


@query("SELECT l_orderkey, l_linenumber, l_extendedprice FROM lineitem WHERE l_extendedprice = (SELECT max(l_extendedprice) FROM lineitem)")
def skyline_one_attribute(spark, sf_dir):
    return skyline(table(spark, sf_dir, "lineitem", "l_orderkey", "l_linenumber", "l_extendedprice"), ["l_extendedprice"])


@query(_sky_sql("c_custkey, c_nationkey, c_acctbal, n", "SELECT c_custkey, c_nationkey, c_acctbal, -count(*) AS n FROM customer JOIN orders ON c_custkey = o_custkey GROUP BY ALL", ["c_acctbal", "n"], "c_nationkey"))
def group_skyline(spark, sf_dir):
    n = table(spark, sf_dir, "orders", "o_custkey").groupBy("o_custkey").agg((-F.count("*")).alias("n"))
    df = table(spark, sf_dir, "customer", "c_custkey", "c_nationkey", "c_acctbal").join(n, F.col("c_custkey") == F.col("o_custkey")).drop("o_custkey")
    return skyline(df, ["c_acctbal", "n"], partition_by=["c_nationkey"])


@query(_sky_sql("s_suppkey, s_acctbal, n", "SELECT s_suppkey, s_acctbal, count(*) AS n FROM supplier JOIN lineitem ON s_suppkey = l_suppkey GROUP BY ALL", ["s_acctbal", "n"], k=3))
def skyband_k(spark, sf_dir):
    n = table(spark, sf_dir, "lineitem", "l_suppkey").groupBy("l_suppkey").agg(F.count("*").alias("n"))
    return skyband(table(spark, sf_dir, "supplier", "s_suppkey", "s_acctbal").join(n, F.col("s_suppkey") == F.col("l_suppkey")).drop("l_suppkey"), ["s_acctbal", "n"], 3)


@query(_sky_sql("p_partkey, p_size, p_retailprice", "SELECT p_partkey, p_size, p_retailprice FROM part", ["p_retailprice"]).replace("q.p_retailprice >= p.p_retailprice AND (q.p_retailprice > p.p_retailprice)", "q.p_retailprice >= p.p_retailprice AND q.p_size <= p.p_size AND (q.p_retailprice > p.p_retailprice OR q.p_size < p.p_size)"))
def skyline_min_max(spark, sf_dir):
    return skyline(table(spark, sf_dir, "part", "p_partkey", "p_size", "p_retailprice"), [("p_size", "MIN"), "p_retailprice"])


_SMALL = Workload(PART + " WHERE p_size BETWEEN 10 AND 40", LINE, WORKLOADS["part_line"].on, WORKLOADS["part_line"].left_prefs, WORKLOADS["part_line"].right_prefs, WORKLOADS["part_line"].columns)


@query(_SMALL.oracle())
def constrained_skyline(spark, sf_dir):
    """The filter stands on the input: other rows no longer dominate."""
    return run_spec(_SMALL.spec(spark, sf_dir), "oneshot").select(*_SMALL.columns)


@query(f"SELECT * FROM ({WORKLOADS['part_line'].oracle()}) WHERE p_size BETWEEN 10 AND 40")
def filtered_skyline(spark, sf_dir):
    """The filter stands on the result: it must not be pushed into the join."""
    return workload(spark, sf_dir, "part_line", "oneshot").where(F.col("p_size").between(10, 40))


@query(f"SELECT *, p_size / 50.0::DOUBLE + l_quantity / 50.0::DOUBLE AS score FROM ({WORKLOADS['part_line'].oracle()}) ORDER BY p_size / 50.0::DOUBLE + l_quantity / 50.0::DOUBLE DESC, l_extendedprice DESC, p_partkey, l_orderkey, l_linenumber LIMIT 10")
def topk_skyline(spark, sf_dir):
    score = F.col("p_size") / F.lit(50.0) + F.col("l_quantity") / F.lit(50.0)
    return workload(spark, sf_dir, "part_line", "oneshot").withColumn("score", score).orderBy(F.desc("score"), F.desc("l_extendedprice"), "p_partkey", "l_orderkey", "l_linenumber").limit(10)


# --- measures and sweeps: rows only ---------------------------------------------------------------------


def _measured(spark, rows: list[dict]) -> DataFrame:
    keys = list(rows[0])
    return spark.createDataFrame([tuple(r[k] for k in keys) for r in rows], keys)


#: The published setting of the sweeps: rows a side, attributes a side, join rate, trie depth; and what is compared there.
N, D, RATE, DEPTH = 100_000, 2, 10.0, 5
RIVALS = ("twosided", "sort_first_round_robin", "sort_first_adaptive")


def _sides(spark, n: int = N, d: int = D, dist: str = "independent", rate: float = RATE) -> Spec:
    return Spec(synthetic(spark, n, d, dist, rate, side="l"), synthetic(spark, n, d, dist, rate, side="r"), [("l_key", "r_key")], [f"l{i}" for i in range(d)], [f"r{i}" for i in range(d)])


def _sweep(spark, points: list[dict], methods: tuple[str, ...] = RIVALS, depth: int = DEPTH) -> DataFrame:
    """Every method at every point; regions of the layered joins are 2^depth."""
    out = []
    for p in points:
        for m in methods:
            out.append({"n": N, "d": D, "dist": "independent", "rate": RATE} | p | measure(_sides(spark, **p), m, **({"depth": depth} if m in ("onesided", "twosided", "oneshot") else {})).row())
            shared.clear(spark)
    return _measured(spark, out)


@query()
def sweep_depth(spark, sf_dir, n: int = 1_000_000, depths=range(1, 13)):
    """Cost by trie depth, both layered joins."""
    out = []
    for method in ("onesided", "twosided"):
        for depth in depths:
            out.append({"depth": depth} | measure(_sides(spark, n), method, depth=depth).row())
            shared.clear(spark)
    return _measured(spark, out)


@query()
def sweep_methods(spark, sf_dir, n: int = N):
    """All methods side by side."""
    return _sweep(spark, [{"n": n}], ("onesided", "twosided", "oneshot", "sort_first_round_robin", "sort_first_adaptive", "iterative", "preference_pruned", "join_then_skyline"))


@query()
def sweep_distribution(spark, sf_dir, n: int = N):
    return _sweep(spark, [{"n": n, "dist": x} for x in ("correlated", "independent", "anticorrelated")])


@query()
def sweep_rate(spark, sf_dir, n: int = N):
    return _sweep(spark, [{"n": n, "rate": x} for x in (0.01, 1.0, 10.0)])


@query()
def sweep_dimensions(spark, sf_dir, n: int = N):
    return _sweep(spark, [{"n": n, "d": x} for x in (2, 3, 4)])


@query()
def sweep_cardinality(spark, sf_dir, sizes=(10_000, 100_000, 1_000_000)):
    return _sweep(spark, [{"n": x} for x in sizes], ("onesided", *RIVALS))


_ANTI = "SELECT CAST(range AS BIGINT) AS {0}_id, CAST(0 AS BIGINT) AS {0}_key, CAST(range AS DOUBLE) AS {0}0, CAST(20 - range AS DOUBLE) AS {0}1 FROM range(20)"


@query(f"SELECT * FROM ({_ANTI.format('l')}) CROSS JOIN ({_ANTI.format('r')})")
def worst_case(spark, sf_dir):
    """Every joined row is a result: nothing can be pruned."""
    spec = Spec(antidiagonal(spark, 20, "l"), antidiagonal(spark, 20, "r"), [("l_key", "r_key")], ["l0", "l1"], ["r0", "r1"])
    return run_spec(spec, "twosided")


@query()
def index_size(spark, sf_dir):
    """Bytes of a key index and of a key and Z index over the order lines."""
    w = WORKLOADS["part_line"]
    side = encode_side(w.side(spark, sf_dir, w.right), [Pref(*p) for p in w.right_prefs], "r", "minmax", "drop", DEPTH)
    base = shared.kept_folder(spark, "pj-index")
    df = side.df.select("l_partkey", F.col("_r_z").alias("z"))
    return _measured(spark, [{"n": side.rows} | {f"{k}_bytes": v for k, v in index_sizes(df, "l_partkey", "z", base).items()}])


@query()
def bound_memory(spark, sf_dir, shares=(1, 10, 100)):
    """Nodes and bytes of the tries of both joins on part and lineitem, by depth and by the number of rows behind them, after the best 50 marks came in; copies of a row are one mark.

    shares: hundredths of both tables' keys, the last being the whole tables, where every depth is measured.
    """
    w, out = WORKLOADS["part_line"], []
    for share in shares:
        sides = []
        for t, sql, prefs, key in (("l", w.left, w.left_prefs, "p_partkey"), ("r", w.right, w.right_prefs, "l_partkey")):
            df = w.side(spark, sf_dir, sql)
            df = df if share >= 100 else df.where(F.pmod(F.xxhash64(key), F.lit(100)) < share)
            sides.append(encode_side(df, [Pref(*p) for p in prefs], t, "minmax", "drop", 10))
        cells = [[(r.a, r.b, r.u) for r in s.df.select(*[grid_code(F.col(f"_{s.tag}n{i}"), 10).alias(c) for i, c in enumerate("ab")], F.col(s.col("min")).alias("u")).distinct().orderBy(F.desc("u"), "a", "b").limit(50).collect()] for s in sides]
        for depth in (1, 2, 4, 6, 8, 10) if share >= 100 else (10,):
            tries = [B.BoundTrie(2, 10, depth) for _ in sides]
            for trie, marks in zip(tries, cells):
                for a, b, u in marks:
                    trie.mark([a, b], u)
            sizes = [t.size() for t in tries]
            for method, own in (("onesided", sizes[1:]), ("twosided", sizes)):
                out.append({"method": method, "left_rows": sides[0].rows, "right_rows": sides[1].rows, "depth": depth, "nodes": sum(x for x, _ in own), "bytes": sum(x for _, x in own)})
    return _measured(spark, out)


# --- the operators around a Pareto join -----------------------------------------------------------------


@query("SELECT s_suppkey, s_nationkey, s_acctbal FROM supplier WHERE s_acctbal > 0")
def scan_parquet(spark, sf_dir):
    return table(spark, sf_dir, "supplier", "s_suppkey", "s_nationkey", "s_acctbal").where("s_acctbal > 0")


@query("SELECT p_partkey, p_size / 50.0::DOUBLE AS size_score, p_retailprice / 1000.0::DOUBLE AS price_score FROM part")
def derive_scores(spark, sf_dir):
    return table(spark, sf_dir, "part", "p_partkey", "p_size", "p_retailprice").selectExpr("p_partkey", "p_size / 50.0D AS size_score", "p_retailprice / 1000.0D AS price_score")


def _hinted(spark, sf_dir, hint: str) -> DataFrame:
    o, c = table(spark, sf_dir, "orders", "o_orderkey", "o_custkey"), table(spark, sf_dir, "customer", "c_custkey", "c_nationkey")
    return o.join(c.hint(hint), F.col("o_custkey") == F.col("c_custkey")).select("o_orderkey", "c_nationkey")


for _h, _q in (("broadcast", "join_broadcast"), ("merge", "join_merge"), ("shuffle_hash", "join_shuffle_hash")):
    QUERIES[_q] = partial(_hinted, hint=_h)
    ORACLES[_q] = "SELECT o_orderkey, c_nationkey FROM orders JOIN customer ON o_custkey = c_custkey"


@query("SELECT c_custkey, o_orderkey FROM customer LEFT JOIN orders ON c_custkey = o_custkey")
def join_outer(spark, sf_dir):
    return table(spark, sf_dir, "customer", "c_custkey").join(table(spark, sf_dir, "orders", "o_orderkey", "o_custkey"), F.col("c_custkey") == F.col("o_custkey"), "left").select("c_custkey", "o_orderkey")


@query("SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders WHERE o_totalprice > 300000)")
def join_semi(spark, sf_dir):
    return table(spark, sf_dir, "customer", "c_custkey").join(table(spark, sf_dir, "orders", "o_custkey", "o_totalprice").where("o_totalprice > 300000"), F.col("c_custkey") == F.col("o_custkey"), "left_semi")


@query("SELECT c_custkey FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders WHERE o_totalprice > 300000)")
def join_anti(spark, sf_dir):
    return table(spark, sf_dir, "customer", "c_custkey").join(table(spark, sf_dir, "orders", "o_custkey", "o_totalprice").where("o_totalprice > 300000"), F.col("c_custkey") == F.col("o_custkey"), "left_anti")


@query("SELECT n_nationkey, r_regionkey FROM nation CROSS JOIN region")
def join_cross(spark, sf_dir):
    """Two tables of fixed size."""
    return table(spark, sf_dir, "nation", "n_nationkey").crossJoin(F.broadcast(table(spark, sf_dir, "region", "r_regionkey")))


@query("SELECT a.l_orderkey, count(*) AS pairs FROM lineitem a JOIN lineitem b ON a.l_orderkey = b.l_orderkey AND a.l_linenumber < b.l_linenumber GROUP BY a.l_orderkey")
def join_self(spark, sf_dir):
    a = table(spark, sf_dir, "lineitem", "l_orderkey", "l_linenumber")
    b = a.select(F.col("l_orderkey").alias("k"), F.col("l_linenumber").alias("n"))
    return a.join(b, (F.col("l_orderkey") == F.col("k")) & (F.col("l_linenumber") < F.col("n"))).groupBy("l_orderkey").agg(F.count("*").alias("pairs"))


@query("SELECT p_brand, count(*) AS n FROM lineitem JOIN (SELECT p_brand, min(p_retailprice) * 10 AS lo, min(p_retailprice) * 10 + 2000 AS hi FROM part GROUP BY p_brand) ON l_extendedprice BETWEEN lo AND hi GROUP BY p_brand")
def range_join_bands(spark, sf_dir):
    bands = table(spark, sf_dir, "part", "p_brand", "p_retailprice").groupBy("p_brand").agg((F.min("p_retailprice") * 10).alias("lo")).withColumn("hi", F.col("lo") + 2000)
    return range_join(table(spark, sf_dir, "lineitem", "l_extendedprice"), bands, "l_extendedprice", "lo", "hi", 1000.0).groupBy("p_brand").agg(F.count("*").alias("n"))


@query("SELECT event_id, (SELECT max_by(v.value, (v.ts, v.value)) FROM events v WHERE v.event_type = 'view' AND v.user_id = e.user_id AND v.ts <= e.ts) AS last_view FROM events e WHERE event_type = 'purchase'")
def asof_join_views(spark, sf_dir):
    e = table(spark, sf_dir, "events", "event_id", "ts", "user_id", "event_type", "value")
    return asof_join(e.where("event_type = 'purchase'").select("event_id", "ts", "user_id"), e.where("event_type = 'view'"), "user_id", "ts", "value", "last_view").select("event_id", "last_view")


@query("SELECT a.event_id AS click_id, b.event_id AS event_id FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR WHERE a.event_type = 'click'")
def interval_join_clicks(spark, sf_dir):
    e = table(spark, sf_dir, "events", "event_id", "ts", "user_id", "event_type").withColumn("ts", F.col("ts").cast("timestamp"))
    clicks = e.where("event_type = 'click'").select(F.col("event_id").alias("click_id"), "user_id", F.col("ts").alias("click_ts"))
    return interval_join(clicks, e.select("event_id", "user_id", "ts"), "user_id", "click_ts", "ts", 3600).select("click_id", "event_id")


@query("SELECT l_orderkey, l_linenumber, l_partkey, l_suppkey FROM lineitem WHERE EXISTS (SELECT 1 FROM orders JOIN customer ON o_custkey = c_custkey WHERE o_orderkey = l_orderkey AND c_acctbal < 0)")
def semi_reduce(spark, sf_dir):
    """Lines thinned to those whose order has a customer with debts, before any wider join."""
    debtors = table(spark, sf_dir, "customer", "c_custkey", "c_acctbal").where("c_acctbal < 0")
    orders = table(spark, sf_dir, "orders", "o_orderkey", "o_custkey").join(debtors, F.col("o_custkey") == F.col("c_custkey"), "left_semi")
    return table(spark, sf_dir, "lineitem", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey").join(orders, F.col("l_orderkey") == F.col("o_orderkey"), "left_semi")


@query("SELECT p_brand, count(*) AS n, min(p_size) AS lo, max(p_size) AS hi FROM part GROUP BY p_brand")
def hash_agg(spark, sf_dir):
    return table(spark, sf_dir, "part", "p_brand", "p_size").groupBy("p_brand").agg(F.count("*").alias("n"), F.min("p_size").alias("lo"), F.max("p_size").alias("hi"))


@query("SELECT l_returnflag, count(DISTINCT l_partkey) AS parts FROM lineitem GROUP BY l_returnflag")
def distinct_agg(spark, sf_dir):
    return table(spark, sf_dir, "lineitem", "l_returnflag", "l_partkey").groupBy("l_returnflag").agg(F.count_distinct("l_partkey").alias("parts"))


@query("SELECT l_returnflag, count(DISTINCT l_partkey) AS parts, TRUE AS near FROM lineitem GROUP BY l_returnflag")
def approx_distinct(spark, sf_dir):
    """The sketch's count stands within five times its stated error of the true one."""
    both = table(spark, sf_dir, "lineitem", "l_returnflag", "l_partkey").groupBy("l_returnflag").agg(F.approx_count_distinct("l_partkey", 0.02).alias("about"), F.count_distinct("l_partkey").alias("parts"))
    return both.select("l_returnflag", "parts", (F.abs(F.col("about") - F.col("parts")) <= 0.1 * F.col("parts")).alias("near"))


@query("SELECT unnest([0.5, 0.9, 0.99])::DOUBLE AS share, TRUE AS near")
def approx_percentiles(spark, sf_dir):
    """The share of rows at or below each approximate percentile is what was asked for, to a thousandth."""
    price = table(spark, sf_dir, "lineitem", "l_extendedprice")
    asked = [0.5, 0.9, 0.99]
    marks = price.agg(F.percentile_approx("l_extendedprice", asked, 10_000).alias("p"), F.count("*").alias("n"))
    below = price.crossJoin(F.broadcast(marks)).groupBy("n").agg(*[F.count_if(F.col("l_extendedprice") <= F.get("p", F.lit(i))).alias(f"c{i}") for i in range(3)])
    return below.select(F.inline(F.array(*[F.struct(F.lit(x).alias("share"), (F.abs(F.col(f"c{i}") / F.col("n") - x) <= 0.001).alias("near")) for i, x in enumerate(asked)])))


@query("SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY GROUPING SETS ((l_returnflag, l_linestatus), (l_returnflag), ())")
def grouping_sets(spark, sf_dir):
    return spark.sql("SELECT l_returnflag, l_linestatus, count(*) AS n FROM {t} GROUP BY GROUPING SETS ((l_returnflag, l_linestatus), (l_returnflag), ())", t=table(spark, sf_dir, "lineitem", "l_returnflag", "l_linestatus"))


for _k in ("cube", "rollup"):
    QUERIES[_k] = partial(lambda spark, sf_dir, kind: getattr(table(spark, sf_dir, "orders", "o_orderstatus", "o_orderpriority"), kind)("o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n")), kind=_k)
    ORACLES[_k] = f"SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY {_k.upper()} (o_orderstatus, o_orderpriority)"


@query("SELECT l_linestatus, count(*) FILTER (l_returnflag = 'A') AS a, count(*) FILTER (l_returnflag = 'N') AS n, count(*) FILTER (l_returnflag = 'R') AS r FROM lineitem GROUP BY l_linestatus")
def pivot(spark, sf_dir):
    p = table(spark, sf_dir, "lineitem", "l_linestatus", "l_returnflag").groupBy("l_linestatus").pivot("l_returnflag", ["A", "N", "R"]).count()
    return p.select("l_linestatus", *[F.coalesce(F.col(c), F.lit(0)).alias(c.lower()) for c in "ANR"])


@query("SELECT p_brand, max_by(p_partkey, (p_size, p_partkey)) AS best, min_by(p_partkey, (p_size, p_partkey)) AS least FROM part GROUP BY p_brand")
def min_max_by(spark, sf_dir):
    key = F.struct("p_size", "p_partkey")
    return table(spark, sf_dir, "part", "p_brand", "p_partkey", "p_size").groupBy("p_brand").agg(F.max_by("p_partkey", key).alias("best"), F.min_by("p_partkey", key).alias("least"))


_BY_PRICE = "PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey"


@query(f"SELECT o_orderkey, row_number() OVER ({_BY_PRICE}) AS rn, rank() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority) AS rk, dense_rank() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority) AS dr FROM orders")
def window_rank(spark, sf_dir):
    w, p = Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey"), Window.partitionBy("o_custkey").orderBy("o_orderpriority")
    return table(spark, sf_dir, "orders", "o_orderkey", "o_custkey", "o_totalprice", "o_orderpriority").select("o_orderkey", F.row_number().over(w).alias("rn"), F.rank().over(p).alias("rk"), F.dense_rank().over(p).alias("dr"))


@query(f"SELECT o_orderkey, ntile(4) OVER ({_BY_PRICE}) AS quarter FROM orders")
def window_ntile(spark, sf_dir):
    w = Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey")
    return table(spark, sf_dir, "orders", "o_orderkey", "o_custkey", "o_totalprice").select("o_orderkey", F.ntile(4).over(w).alias("quarter"))


@query("SELECT event_id, lag(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS before FROM events")
def window_lag(spark, sf_dir):
    return table(spark, sf_dir, "events", "event_id", "user_id", "ts").select("event_id", F.lag("event_id").over(Window.partitionBy("user_id").orderBy("ts", "event_id")).alias("before"))


@query("SELECT event_id, max(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS best FROM events")
def window_frame_rows(spark, sf_dir):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return table(spark, sf_dir, "events", "event_id", "user_id", "ts", "value").select("event_id", F.max("value").over(w).alias("best"))


@query("SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) RANGE BETWEEN 86400000000 PRECEDING AND CURRENT ROW) AS in_day FROM events")
def window_frame_range(spark, sf_dir):
    e = table(spark, sf_dir, "events", "event_id", "user_id", "ts").withColumn("us", F.unix_micros(F.col("ts").cast("timestamp")))
    w = Window.partitionBy("user_id").orderBy("us").rangeBetween(-86_400_000_000, 0)
    return e.select("event_id", F.count("*").over(w).alias("in_day"))


@query("SELECT p_brand, p_partkey, p_size FROM (SELECT *, row_number() OVER (PARTITION BY p_brand ORDER BY p_size DESC, p_partkey) AS k FROM part) WHERE k <= 3")
def topk_per_group(spark, sf_dir):
    w = Window.partitionBy("p_brand").orderBy(F.desc("p_size"), "p_partkey")
    return table(spark, sf_dir, "part", "p_brand", "p_partkey", "p_size").withColumn("k", F.row_number().over(w)).where("k <= 3").drop("k")


def _keys(spark, sf_dir) -> tuple[DataFrame, DataFrame]:
    return table(spark, sf_dir, "orders", "o_custkey").select(F.col("o_custkey").alias("k")), table(spark, sf_dir, "customer", "c_custkey").select(F.col("c_custkey").alias("k"))


for _q, _f, _s in (("union_all", "unionAll", "UNION ALL"), ("intersect_all", "intersectAll", "INTERSECT ALL"), ("except_all", "exceptAll", "EXCEPT ALL")):
    QUERIES[_q] = partial(lambda spark, sf_dir, kind: getattr(_keys(spark, sf_dir)[0], kind)(_keys(spark, sf_dir)[1]), kind=_f)
    ORACLES[_q] = f"SELECT o_custkey AS k FROM orders {_s} SELECT c_custkey AS k FROM customer"


@query("SELECT c_custkey AS k FROM customer UNION SELECT o_custkey AS k FROM orders")
def distinct_union(spark, sf_dir):
    a, b = _keys(spark, sf_dir)
    return a.union(b).distinct()


@query("SELECT p_partkey, greatest(p_size, 25) AS hi, least(p_size, 25) AS lo, CAST(floor(p_retailprice / 10) AS BIGINT) AS tens FROM part")
def math_fn(spark, sf_dir):
    return table(spark, sf_dir, "part", "p_partkey", "p_size", "p_retailprice").select("p_partkey", F.greatest("p_size", F.lit(25)).alias("hi"), F.least("p_size", F.lit(25)).alias("lo"), F.floor(F.col("p_retailprice") / 10).cast("long").alias("tens"))


@query("SELECT p_partkey, p_partkey & 7 AS low, p_partkey >> 3 AS high, xor(p_partkey, 5) AS x FROM part")
def bit_fn(spark, sf_dir):
    k = F.col("p_partkey")
    return table(spark, sf_dir, "part", "p_partkey").select("p_partkey", k.bitwiseAND(F.lit(7).cast("long")).alias("low"), F.shiftright(k, 3).alias("high"), k.bitwiseXOR(F.lit(5).cast("long")).alias("x"))


@query("SELECT p_partkey, substr(p_name, 1, 3) AS head, length(p_name) AS n, regexp_extract(p_brand, '[0-9]+') AS number, split_part(p_name, ' ', 1) AS first FROM part")
def string_fn(spark, sf_dir):
    return table(spark, sf_dir, "part", "p_partkey", "p_name", "p_brand").select("p_partkey", F.substring("p_name", 1, 3).alias("head"), F.length("p_name").alias("n"), F.regexp_extract("p_brand", "[0-9]+", 0).alias("number"), F.split_part("p_name", F.lit(" "), F.lit(1)).alias("first"))


@query("SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, date_diff('day', DATE '1970-01-01', CAST(o_orderdate AS DATE)) AS days FROM orders")
def date_fn(spark, sf_dir):
    d = F.col("o_orderdate").cast("date")
    return table(spark, sf_dir, "orders", "o_orderkey", "o_orderdate").select("o_orderkey", F.year(d).cast("long").alias("y"), F.month(d).cast("long").alias("m"), F.unix_date(d).cast("long").alias("days"))


@query("SELECT vec_id, CAST(embedding[1] AS DOUBLE) AS first, len(embedding) AS n, len(list_filter(embedding, lambda x: x > 0)) AS positive FROM embeddings")
def array_fn(spark, sf_dir):
    return table(spark, sf_dir, "embeddings", "vec_id", "embedding").select("vec_id", F.element_at("embedding", 1).cast("double").alias("first"), F.size("embedding").cast("long").alias("n"), F.size(F.filter("embedding", lambda x: x > 0)).cast("long").alias("positive"))


@query("SELECT event_id, CAST(props ->> 'k' AS BIGINT) AS k FROM events")
def json_fn(spark, sf_dir):
    return table(spark, sf_dir, "events", "event_id", "props").select("event_id", F.from_json("props", "k long")["k"].alias("k"))


@query("SELECT CAST(props ->> 'k' AS BIGINT) AS k, count(*) AS n FROM events GROUP BY 1")
def map_fn(spark, sf_dir):
    m = F.from_json("props", "map<string,long>")
    return table(spark, sf_dir, "events", "props").select(F.explode(F.map_entries(m)).alias("e")).groupBy(F.col("e.value").alias("k")).agg(F.count("*").alias("n"))


@query("SELECT o_orderkey, o_totalprice FROM orders WHERE o_totalprice > (SELECT max(o_totalprice) * 0.99::DOUBLE FROM orders)")
def scalar_subquery(spark, sf_dir):
    return spark.sql("SELECT o_orderkey, o_totalprice FROM {o} WHERE o_totalprice > (SELECT max(o_totalprice) * 0.99D FROM {o})", o=table(spark, sf_dir, "orders", "o_orderkey", "o_totalprice"))


@query("WITH c AS (SELECT o_custkey, count(*) AS n FROM orders GROUP BY o_custkey) SELECT n, count(*) AS customers FROM c GROUP BY n")
def cte_query(spark, sf_dir):
    return spark.sql("WITH c AS (SELECT o_custkey, count(*) AS n FROM {o} GROUP BY o_custkey) SELECT n, count(*) AS customers FROM c GROUP BY n", o=table(spark, sf_dir, "orders", "o_custkey"))


@query(f"SELECT l_orderkey, l_partkey, l_linenumber, {_duck_z()} AS z FROM ({_GRID})")
def udf_zcode(spark, sf_dir):
    from .functions.udfs import register

    register(spark)
    return _grid(spark, sf_dir).selectExpr("l_orderkey", "l_partkey", "l_linenumber", "pj_zcode(q, s, 6) AS z")


@query(f"SELECT l_partkey, count(*) FILTER (40 >= q AND 40 >= s AND (40 > q OR 40 > s)) AS n FROM ({_GRID}) GROUP BY l_partkey")
def udaf_dominated_count(spark, sf_dir):
    from .functions.udfs import register

    register(spark)
    return _grid(spark, sf_dir).groupBy("l_partkey").agg(F.expr("pj_dominated_count(q, s, 40L, 40L)").alias("n"))


@query(f"SELECT p AS region, d AS depth, p >> (4 - d) AS prefix FROM ({_REGIONS}), (SELECT range AS d FROM range(1, 5))")
def udtf_prefixes(spark, sf_dir):
    from .functions.udfs import register

    register(spark)
    return spark.sql("SELECT r.id AS region, CAST(t.depth AS BIGINT) AS depth, t.prefix FROM {r} r, LATERAL pj_prefixes(r.id, 4) t", r=_regions(spark, sf_dir))


# --- streams, drained over the table: the batch form is the twin ------------------------------------------


def _events(spark, sf_dir) -> DataFrame:
    return streams.read_events(spark, sf_dir).withColumn("ts", F.to_timestamp(F.col("ts")))


@query("SELECT CAST(epoch(date_trunc('day', ts)) AS BIGINT) AS start_s, event_type, count(*) AS n FROM events GROUP BY 1, 2")
def stream_tumbling(spark, sf_dir):
    return streams.drained(streams.tumbling(_events(spark, sf_dir)), "pj_tumbling")


@query("SELECT CAST(epoch(time_bucket(INTERVAL 6 HOUR, ts)) AS BIGINT) - k * 21600 AS start_s, count(*) AS n FROM events, (SELECT range AS k FROM range(4)) GROUP BY 1")
def stream_sliding(spark, sf_dir):
    return streams.drained(streams.sliding(_events(spark, sf_dir)), "pj_sliding")


@query("WITH e AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER w < INTERVAL 2 HOUR THEN 0 ELSE 1 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), s AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM e) SELECT epoch_us(min(ts)) AS start_us, user_id, count(*) AS n FROM s GROUP BY user_id, k")
def stream_session(spark, sf_dir):
    return streams.drained(streams.sessions(_events(spark, sf_dir)), "pj_sessions")


@query(_sky_sql("start_s, user_id, n, top", "SELECT CAST(epoch(date_trunc('day', ts)) AS BIGINT) AS start_s, user_id, CAST(count(*) AS DOUBLE) AS n, max(value) AS top FROM events GROUP BY 1, 2", ["n", "top"], "start_s"))
def stream_skyline(spark, sf_dir):
    return streams.window_skyline(streams.drained(streams.activity(_events(spark, sf_dir)), "pj_activity"))


@query("SELECT a.event_id AS first_id, b.event_id AS then_id FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR WHERE a.event_type = 'click' AND b.event_type = 'purchase'")
def stream_stream_join(spark, sf_dir):
    return streams.drained(streams.clicks_with_purchases(_events(spark, sf_dir)).select("first_id", "then_id"), "pj_clicks", "append")


@query("SELECT n_nationkey, count(*) AS n FROM events JOIN nation ON user_id % 25 = n_nationkey GROUP BY n_nationkey")
def stream_static_join(spark, sf_dir):
    nation = table(spark, sf_dir, "nation", "n_nationkey")
    e = _events(spark, sf_dir).withColumn("n_nationkey", (F.col("user_id") % 25).cast(nation.schema["n_nationkey"].dataType))
    return streams.drained(streams.with_static(e, F.broadcast(nation), "n_nationkey").groupBy("n_nationkey").agg(F.count("*").alias("n")), "pj_static")


@query("SELECT DISTINCT event_id FROM events")
def stream_dedup(spark, sf_dir):
    """Every event comes twice; each is handed on once."""
    twice = _events(spark, sf_dir).withColumn("copy", F.explode(F.array(F.lit(1), F.lit(2)))).drop("copy")
    return streams.drained(streams.distinct_events(twice).select("event_id"), "pj_dedup", "append")


@query("SELECT p_partkey, p_size >= 25 AND p_retailprice >= 905 AND (p_size > 25 OR p_retailprice > 905) AS wins FROM part")
def udf_dominates(spark, sf_dir):
    from .functions.udfs import register

    register(spark)
    return table(spark, sf_dir, "part", "p_partkey", "p_size", "p_retailprice").selectExpr("p_partkey", "pj_dominates(array(CAST(p_size AS DOUBLE), p_retailprice), array(25.0D, 905.0D)) AS wins")
