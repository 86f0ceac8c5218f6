"""URL filter: fixed host/path rules, and association rules mined from labelled URLs.

A URL without a fixed rule is judged by mined rules: FP-growth finds combinations of URL tokens with the
mark of a bad label among labelled URLs; combinations that are frequent and confident enough, and of which
no part is a rule, block. Rules have at most `max_rule` tokens, taken from anywhere in the URL: a URL with many
frequent tokens gives FP-growth several baskets, which together hold all its combinations of that length, so no
basket grows with the URL. Counts are then made over the whole URLs.

Rules are matched through an inverted index that holds each rule under its rarest token alone; a URL that
has this token is tested for the others in place. So a token that stands in most URLs brings nothing together.

Defined results: a null URL, or one without "://", has empty host and path, no tokens and is allowed unless
a fixed rule fits; equal URLs get equal verdicts; no labels, or none bad, mean no mined rule; other columns of
the input, whatever their names, are ignored.
"""

from __future__ import annotations

from pyspark.ml.fpm import FPGrowth
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import common

#: Fixed values: (host, path, verdict).
RULES = (("net", "/", "block"), ("example.net", "/en/", "allow"), ("example.com", "/de/", "block"), ("org", "/fr/", "allow"))
BAD = "\x00bad"
#: max_sample bounds the labelled URLs, max_rule the tokens of a rule, basket the tokens FP-growth sees at once (a multiple of max_rule).
PARAMS = {"min_support": 0.002, "min_count": 5, "min_confidence": 0.6, "max_sample": 2_000_000, "max_rule": 3, "basket": 9, "max_broadcast": 200_000}


def url_parts(url: Column) -> tuple[Column, Column]:
    """(host with A-Z lower-cased, path) as the contract reads them."""
    at = F.instr(url, "://")
    rest = F.when(at > 0, F.substr(url, at + 3)).otherwise(F.lit(""))
    host = F.regexp_extract(rest, r"(?s)^([^/?#]*)", 1)
    path = F.regexp_extract(F.substr(rest, F.length(host) + 1), r"(?s)^([^?#]*)", 1)
    low = F.translate(host, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    return F.coalesce(low, F.lit("")), F.coalesce(path, F.lit(""))


def fixed_rule(host: Column, path: Column) -> Column:
    """The longest rule that fits, as struct(rule, verdict); null where none fits."""
    out = F.lit(None).cast("struct<rule:string,verdict:string>")
    for h, p, verdict in sorted(RULES, key=lambda r: len(r[0]) + len(r[1])):
        fits = ((host == h) | host.endswith("." + h)) & path.startswith(p)
        out = F.when(fits, F.struct(F.lit(h + p).alias("rule"), F.lit(verdict).alias("verdict"))).otherwise(out)
    return out


def tokens(host: Column, path: Column) -> Column:
    """Distinct tokens: labels of the host and segments of the path, told apart by a prefix; numbers as one."""
    labels = F.transform(F.filter(F.split(host, "[.]"), lambda t: t != ""), lambda t: F.concat(F.lit("h:"), t))
    steps = F.filter(F.split(F.lower(path), "[/_.~%+-]+"), lambda t: t != "")
    return F.array_distinct(F.concat(labels, F.transform(steps, lambda t: F.concat(F.lit("p:"), F.regexp_replace(t, "^[0-9]+$", "0")))))


def baskets(items: Column, size: int, rule: int) -> Column:
    """Lists of at most `size` items that together hold every `rule` of them: unions of `rule` blocks of equal length."""
    step = size // rule
    n = F.ceil(F.size(items) / F.lit(step)).cast("int")
    blocks = F.transform(F.sequence(F.lit(0), n - 1), lambda k: F.slice(items, k * step + 1, step))
    sets = F.transform(F.sequence(F.lit(0), n - 1), lambda i: F.array(i))
    for _ in range(rule - 1):  # longer by one block each time, in rising order
        sets = F.flatten(F.transform(sets, lambda c: F.transform(F.filter(F.sequence(F.lit(0), n - 1), lambda j: j > F.element_at(c, -1)), lambda j: F.concat(c, F.array(j)))))
    spread = F.transform(sets, lambda c: F.flatten(F.transform(c, lambda j: F.get(blocks, j))))
    return F.when(F.size(items) <= size, F.array(items)).otherwise(spread)


def indexed(sets: DataFrame, counts: DataFrame, name: str) -> DataFrame:
    """sets (tokens, ...) with `name`, their rarest token by counts (token, n); tokens that are not counted come first."""
    each = sets.select(F.xxhash64("tokens").alias("set_id"), F.explode("tokens").alias("token")).join(counts, "token", "left")
    rare = each.groupBy("set_id").agg(F.min(F.struct(F.coalesce("n", F.lit(0)).alias("n"), "token")).alias("rare")).select("set_id", F.col("rare.token").alias(name))
    return sets.withColumn("set_id", F.xxhash64("tokens")).join(rare, "set_id")


def holders(urls: DataFrame, index: DataFrame, max_broadcast: int) -> DataFrame:
    """urls (tokens, ...) with each set of the index (set_id, key_token, set_tokens) that they hold."""
    found = urls.withColumn("key_token", F.explode("tokens")).join(common.lean(index, max_broadcast, "url-index"), "key_token")
    return found.where(F.forall("set_tokens", lambda t: F.array_contains("tokens", t)))


def mine(labelled: DataFrame, params: dict | None = None) -> DataFrame:
    """labelled (tokens, bad) to rules (tokens, support, confidence): all sets of up to max_rule tokens that are frequent and confident enough."""
    p = PARAMS | (params or {})
    n = labelled.count()
    spark = common.session_of(labelled)
    none = spark.createDataFrame([], "tokens array<string>, support double, confidence double")
    if not n:
        return none
    if n > p["max_sample"]:
        labelled = labelled.where(F.shiftrightunsigned(F.xxhash64("tokens", "key"), 1) < int(2.0**63 * p["max_sample"] / n))
    items = common.cut(labelled.select("tokens", "bad").where(F.size("tokens") > 0).groupBy("tokens", "bad").agg(F.count("*").alias("urls")), "url-items")
    bad = items.where("bad")
    row = items.agg(F.sum("urls"), F.sum(F.when(F.col("bad"), F.col("urls")))).first()
    n, n_bad = row[0] or 0, row[1] or 0
    least = max(p["min_count"], p["min_support"] * n_bad)
    if least > n_bad:
        return none
    # a token that is not frequent among bad URLs is in no rule; what is left is dealt to baskets
    often = common.cut(bad.select(F.explode("tokens").alias("token"), "urls").groupBy("token").agg(F.sum("urls").alias("n")).where(F.col("n") >= least), "url-often")
    kept = bad.select(F.xxhash64("tokens").alias("row"), F.explode("tokens").alias("token"), "urls").join(often.select("token"), "token", "left_semi").groupBy("row", "urls").agg(F.array_sort(F.collect_set("token")).alias("own"))
    spread = kept.select(F.explode(baskets(F.col("own"), p["basket"], p["max_rule"])).alias("items"), "urls")
    spread = common.cut(spread.select("items", F.explode(F.sequence(F.lit(1).cast("long"), "urls"))).select("items"), "url-baskets")
    m = spread.count()
    if not m:
        return none
    # a set has at least as many baskets as URLs, so none that is frequent is missed; what is too rare falls out at the count
    found = FPGrowth(itemsCol="items", minSupport=min(1.0, least / m), minConfidence=1.0).fit(spread).freqItemsets
    sets = common.cut(found.where(F.size("items") <= p["max_rule"]).select(F.array_sort("items").alias("tokens")).distinct(), "url-sets")
    index = indexed(sets, items.select(F.explode("tokens").alias("token"), "urls").groupBy("token").agg(F.sum("urls").alias("n")), "key_token")
    hits = holders(items, index.select("set_id", "key_token", F.col("tokens").alias("set_tokens")), p["max_broadcast"])
    total = hits.groupBy("set_tokens").agg(F.sum("urls").alias("n_all"), F.sum(F.when(F.col("bad"), F.col("urls")).otherwise(0)).alias("n_bad"))
    scored = total.where(F.col("n_bad") >= least).withColumn("confidence", F.col("n_bad") / F.col("n_all")).where(F.col("confidence") >= p["min_confidence"])
    return scored.select(F.col("set_tokens").alias("tokens"), (F.col("n_bad") / F.lit(float(n))).alias("support"), "confidence")


def minimal(rules: DataFrame) -> DataFrame:
    """Rules of which no part is a rule. A rule has few tokens, so its parts are listed and looked up."""
    parts = F.transform(
        F.sequence(F.lit(1), F.pow(F.lit(2), F.size("tokens")).cast("int") - 2),
        lambda mask: F.filter("tokens", lambda _, i: F.pow(F.lit(2), i).cast("int").bitwiseAND(mask) > 0),
    )
    many = rules.where(F.size("tokens") > 1)
    covered = many.select("tokens", F.explode(parts).alias("part")).join(rules.select(F.col("tokens").alias("part")), "part", "left_semi").select("tokens").distinct()
    return rules.join(covered, "tokens", "left_anti")


def matched(urls: DataFrame, rules: DataFrame, key: list[str], max_broadcast: int) -> DataFrame:
    """Keys of the URLs (key columns, tokens) that hold every token of some rule."""
    used = common.lean(rules.select(F.explode("tokens").alias("token")).distinct(), max_broadcast, "url-used")
    counts = urls.select(F.explode("tokens").alias("token")).join(used, "token", "left_semi").groupBy("token").agg(F.count("*").alias("n"))
    index = indexed(rules.select("tokens"), counts, "key_token").select("set_id", "key_token", F.col("tokens").alias("set_tokens"))
    return holders(urls.select(*key, "tokens"), index, max_broadcast).select(*key).distinct()


def labels_by_path(pages: DataFrame, labels: DataFrame, id_col: str = "page_id", url_col: str = "url", label_id: str = "doc_id") -> DataFrame:
    """(id, bad) of pages whose URL names a labelled document: the number that its path ends with. Bad is toxic or of low quality."""
    _, path = url_parts(F.col(url_col))
    named = pages.select(F.col(id_col).alias("_page"), F.regexp_extract(path, r"/([0-9]{1,18})(?:\.[A-Za-z]+)?/?$", 1).try_cast("long").alias("_doc")).where(F.col("_doc").isNotNull())
    marks = labels.where(F.col(label_id).isNotNull()).groupBy(F.col(label_id).cast("long").alias("_doc")).agg(F.max((F.col("toxic") == 1) | (F.col("quality") == 0)).alias("bad"))
    return named.join(marks, "_doc").select(F.col("_page").alias(id_col), F.coalesce("bad", F.lit(False)).alias("bad"))


def judge(pages: DataFrame, marks: DataFrame | None, id_col: str = "page_id", url_col: str = "url", params: dict | None = None) -> DataFrame:
    """Every row of pages as id, host, path, rule, verdict, mined. marks: (id, bad) of the labelled pages; repeated ids are bad if one is."""
    p = PARAMS | (params or {})
    host, path = url_parts(F.col(url_col))
    df = pages.select(F.col(id_col).alias("_id"), host.alias("host"), path.alias("path")).withColumn("_fixed", fixed_rule(F.col("host"), F.col("path")))
    mined = F.lit(False)
    if marks is not None:
        own = marks.select(F.col(id_col).alias("_mark"), "bad").where(F.col("_mark").isNotNull()).groupBy("_mark").agg(F.max("bad").alias("bad"))
        labelled = df.where("host <> ''").join(own, F.col("_id") == F.col("_mark")).select(tokens(F.col("host"), F.col("path")).alias("tokens"), F.xxhash64("_id").alias("key"), F.coalesce("bad", F.lit(False)).alias("bad"))
        rules = common.cut(minimal(common.cut(mine(labelled, p), "url-rules")), "url-minimal")
        if not rules.isEmpty():
            urls = df.where("host <> ''").select("host", "path").distinct().withColumn("tokens", tokens(F.col("host"), F.col("path")))
            hits = common.lean(matched(urls, rules, ["host", "path"], p["max_broadcast"]).withColumn("_hit", F.lit(True)), p["max_broadcast"], "url-hits")
            df = df.join(hits, ["host", "path"], "left")
            mined = F.coalesce("_hit", F.lit(False))
    return df.select(F.col("_id").alias(id_col), "host", "path", F.col("_fixed.rule").alias("rule"), F.coalesce("_fixed.verdict", F.when(mined, "block").otherwise("allow")).alias("verdict"), mined.alias("mined"))


def op2_url_rules(spark, sf_dir: str) -> DataFrame:
    pages, labels = common.table(spark, sf_dir, "pages"), common.table(spark, sf_dir, "labels")
    return judge(pages, labels_by_path(pages, labels))


def url_fixed_rules(spark, sf_dir: str) -> DataFrame:
    """Host, path and fixed rule of every page: the part of op2_url_rules that SQL can say."""
    host, path = url_parts(F.col("url"))
    df = common.table(spark, sf_dir, "pages").select("page_id", host.alias("host"), path.alias("path")).withColumn("fixed", fixed_rule(F.col("host"), F.col("path")))
    return df.select("page_id", "host", "path", F.col("fixed.rule").alias("rule"), F.col("fixed.verdict").alias("verdict"))


def _oracle() -> str:
    cases = {"rule": [], "verdict": []}
    for h, p, verdict in sorted(RULES, key=lambda r: -len(r[0]) - len(r[1])):
        fits = f"WHEN (host = '{h}' OR ends_with(host, '.{h}')) AND starts_with(path, '{p}') THEN "
        cases["rule"].append(fits + f"'{h}{p}'")
        cases["verdict"].append(fits + f"'{verdict}'")
    return f"""
WITH a AS (SELECT page_id, CASE WHEN strpos(url, '://') > 0 THEN substr(url, strpos(url, '://') + 3) ELSE '' END AS rest FROM pages),
b AS (SELECT page_id, rest, regexp_extract(rest, '^[^/?#]*') AS h FROM a),
c AS (SELECT page_id, translate(h, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host, regexp_extract(substr(rest, length(h) + 1), '^[^?#]*') AS path FROM b)
SELECT page_id, host, path, CASE {" ".join(cases["rule"])} END AS rule, CASE {" ".join(cases["verdict"])} END AS verdict FROM c
"""


ORACLE = _oracle()
