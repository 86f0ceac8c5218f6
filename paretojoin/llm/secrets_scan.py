"""Secret scanning with multipart credential linking, in DataFrame functions alone.

Sure spans (assignments of passwords and tokens, access identifiers, long hex runs) are reported wherever
they stand. Weak candidates (login names, mixed-case opaque runs, endpoints) say little alone: an interval
join within each text reports one only when a complementary part, which shares no character with it, stands
within `scope` code points before or after it (from the end of one to the start of the other).
The join is on row and position bin: a part offers its end to what follows and its start to what precedes,
so each side of a candidate meets no more parts than end or start in two bins of text.

Defined results: null and empty texts hold no span; equal rows give equal results, one for each row; rows
with a null id are kept; other columns are ignored. Positions are code points, end exclusive.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import common

# The base patterns, with the group whose length counts and its least length.
ASSIGN = r"""(?i:(password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = r"AKIA[A-Z0-9]{16,}"
HEX = r"[0-9a-f]{24,}"
# Weak candidates.
LOGIN = r"""(?<![A-Za-z0-9])(?i:(user|username|login|account|client_?id|key_?id))["']?\x20*[:=]\x20*["']?([A-Za-z0-9@._-]+)"""
OPAQUE = r"(?<![A-Za-z0-9+/_=-])(?=[A-Za-z+/_=-]*[0-9])(?=[A-Z0-9+/_=-]*[a-z])(?=[a-z0-9+/_=-]*[A-Z])[A-Za-z0-9+/_=-]{20,}"
ENDPOINT = r"""https?://[^\x20\x09-\x0D"'<>]+|(?<![0-9.])[0-9]{1,3}(?:\.[0-9]{1,3}){3}(?::[0-9]{1,5})?(?![0-9.])"""

#: kind: (pattern, group, least length, role, weak); kinds sort in this order.
KINDS = {
    "assign": (ASSIGN, 2, 6, "secret", False),
    "access": (ACCESS, 0, 20, "access", False),
    "hex": (HEX, 0, 24, "secret", False),
    "login": (LOGIN, 2, 3, "access", True),
    "opaque": (OPAQUE, 0, 20, "secret", True),
    "endpoint": (ENDPOINT, 0, 7, "endpoint", True),
}
#: A weak part of this role is shown by parts of those roles nearby.
COMPLEMENTS = {"access": ("secret",), "secret": ("access", "endpoint"), "endpoint": ("secret",)}

SPAN = "array<struct<start:int,rank:int,stop:int,kind:string,role:string>>"


def spans_of(text: str, kind: str, rank: int) -> Column:
    """Spans of one kind: what stands between matches, and the matches, give the places."""
    pattern, group, least, role, _ = KINDS[kind]
    p = F.lit(pattern)
    found = F.regexp_extract_all(text, p, F.lit(0))
    valued = F.regexp_extract_all(text, p, F.lit(group))
    gaps = F.split(text, pattern, -1)
    # lengths of gap and match by turns; the running sum is kept with the list
    walk = F.aggregate(
        F.arrays_zip(gaps.alias("gap"), found.alias("hit"), valued.alias("value")),
        F.struct(F.lit(0).alias("at"), F.array().cast(SPAN).alias("out")),
        lambda acc, x: F.struct(
            (acc["at"] + F.length(x["gap"]) + F.coalesce(F.length(x["hit"]), F.lit(0))).alias("at"),
            F.when(
                F.length(x["value"]) >= least,
                F.concat(
                    acc["out"],
                    F.array(
                        F.struct(
                            (acc["at"] + F.length(x["gap"])).alias("start"),
                            F.lit(rank).alias("rank"),
                            (acc["at"] + F.length(x["gap"]) + F.length(x["hit"])).alias("stop"),
                            F.lit(kind).alias("kind"),
                            F.lit(role).alias("role"),
                        )
                    ).cast(SPAN),
                ),
            )
            .otherwise(acc["out"])
            .alias("out"),
        ),
    )["out"]
    return F.when(F.col(text).rlike(pattern), walk).otherwise(F.array().cast(SPAN))


def joined(spans: Column) -> Column:
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["stop"].cast("string"))), ",")


def parts(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """id, row key, base (sorted sure spans), weak (sorted weak spans that overlap no sure one)."""
    df = docs.select(id_col, common.text_of(text_col).alias("_t")).withColumn("row_key", common.row_key(id_col, "_t"))
    df = df.select(id_col, "row_key", *[spans_of("_t", k, i).alias(f"_{k}") for i, k in enumerate(KINDS)])
    sure = [k for k, v in KINDS.items() if not v[4]]
    df = df.withColumn("base", F.array_sort(F.concat(*[F.col(f"_{k}") for k in sure])))
    return df.select(
        id_col,
        "row_key",
        *[F.size(f"_{k}").cast("long").alias(f"n_{k}") for k in sure],
        "base",
        F.array_sort(F.concat(*[F.col(f"_{k}") for k, v in KINDS.items() if v[4]])).alias("weak"),
    )


def linked(found: DataFrame, id_col: str, scope: int) -> DataFrame:
    """Weak spans with a complementary part in scope: an interval join within each row."""
    busy = found.where((F.size("weak") > 0) & (F.size("base") + F.size("weak") > 1)).select(F.col(id_col).alias("_id"), "row_key", "base", "weak").dropDuplicates(["_id", "row_key"])
    bin_ = lambda at: f"CAST(floor(({at}) / {scope}) AS BIGINT)"
    # a part before a candidate is met by its end, one after it by its start
    every = busy.select("_id", "row_key", F.explode(F.concat("base", "weak")).alias("c")).select("_id", "row_key", F.col("c.role").alias("c_role"), F.inline(F.expr("array(struct(true AS before, c.stop AS at), struct(false AS before, c.start AS at))")))
    every = every.withColumn("bin", F.expr(bin_("at")))
    weak = busy.select("_id", "row_key", F.explode("weak").alias("span")).select("_id", "row_key", "span", F.inline(F.expr(f"array(struct(true AS before, span.start AS edge, span.start - {scope} AS low), struct(false AS before, span.stop AS edge, span.stop AS low))")))
    weak = weak.withColumn("bin", F.explode(F.expr(f"sequence({bin_('low')}, {bin_(f'low + {scope}')})")))
    fits = F.lit(False)
    for role, others in COMPLEMENTS.items():
        fits = fits | ((F.col("w.span.role") == role) & F.col("e.c_role").isin(*others))
    met = weak.alias("w").join(
        every.alias("e"),
        F.col("w._id").eqNullSafe(F.col("e._id")) & (F.col("w.row_key") == F.col("e.row_key")) & (F.col("w.before") == F.col("e.before")) & (F.col("w.bin") == F.col("e.bin")) & F.col("e.at").between(F.col("w.low"), F.col("w.low") + scope) & fits,
        "left_semi",
    )
    return met.groupBy("_id", F.col("row_key").alias("_key")).agg(F.array_sort(F.collect_set("span")).alias("linked"))


def scan(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", scope: int = 200) -> DataFrame:
    """Every row of docs with its counts and spans (base; linked: weak ones that were shown)."""
    found = common.cut(parts(docs, id_col, text_col), "secrets", wide=False)
    overlaps = lambda w: F.exists("base", lambda b: (b["start"] < w["stop"]) & (w["start"] < b["stop"]))
    found = found.withColumn("weak", F.filter("weak", lambda w: ~overlaps(w)))
    more = linked(found, id_col, scope)
    df = found.join(more, found[id_col].eqNullSafe(more["_id"]) & (found["row_key"] == more["_key"]), "left").drop("_id", "_key", "weak")
    return df.withColumn("linked", F.coalesce("linked", F.array().cast(SPAN))).withColumn("spans", F.array_sort(F.concat("base", "linked")))


def op3_secrets(spark, sf_dir: str) -> DataFrame:
    df = scan(common.table(spark, sf_dir, "documents"))
    return df.select("doc_id", "n_assign", "n_access", "n_hex", F.sha2(joined(F.col("base")), 256).alias("base_sha256"), joined(F.col("spans")).alias("spans"))


def secret_base_spans(spark, sf_dir: str) -> DataFrame:
    """Counts and digest of the sure spans: the part of op3_secrets that SQL can say."""
    return op3_secrets(spark, sf_dir).drop("spans")


def _oracle() -> str:
    either = "".join(f"[{c.upper()}{c}]" if c.isalpha() else c for c in "password|passwd|secret|token|api_?key")
    patterns = {"assign": (f"(?:{either})" + r"""["'']?\x20*[:=]\x20*["'']?([A-Za-z0-9+/_.=-]+)""", 1, 6), "access": ("AKIA[A-Z0-9]+", 0, 20), "hex": ("[0-9a-f]+", 0, 24)}
    each = [
        f"SELECT doc_id, {k} AS rank, '{kind}' AS kind, {least} AS least, string_split_regex(t, '{p}') AS gaps, regexp_extract_all(t, '{p}') AS hits, regexp_extract_all(t, '{p}', {group}) AS vals FROM d"
        for k, (kind, (p, group, least)) in enumerate(patterns.items())
    ]
    counts = ", ".join(f"coalesce(count(*) FILTER (kind = '{k}'), 0) AS n_{k}" for k in patterns)
    return f"""
WITH d AS (SELECT doc_id, coalesce(text, '') AS t FROM documents),
m AS ({" UNION ALL ".join(each)}),
u AS (SELECT doc_id, rank, kind, least, gaps, hits, vals, unnest(range(1, len(hits) + 1)) AS i FROM m WHERE len(hits) > 0),
s AS (SELECT doc_id, rank, kind, list_sum(list_transform(gaps[1:i], lambda x: length(x))) + coalesce(list_sum(list_transform(hits[1:i - 1], lambda x: length(x))), 0) AS a, length(hits[i]) AS n FROM u WHERE length(vals[i]) >= least),
j AS (SELECT doc_id, {counts}, sha256(coalesce(string_agg(kind || ':' || CAST(a AS BIGINT) || ':' || CAST(a + n AS BIGINT), ',' ORDER BY a, rank), '')) AS base_sha256 FROM s GROUP BY doc_id)
SELECT d.doc_id, coalesce(n_assign, 0) AS n_assign, coalesce(n_access, 0) AS n_access, coalesce(n_hex, 0) AS n_hex, coalesce(base_sha256, sha256('')) AS base_sha256 FROM d LEFT JOIN j USING (doc_id)
"""


ORACLE = _oracle()
