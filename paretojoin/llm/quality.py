"""Quality rules by distribution divergence, in DataFrame functions alone.

A text is summarised by two histograms: classes of characters and common words. Each is held against the same
histograms of whole languages by the Jensen-Shannon distance (root of the divergence, base 2); the nearest
language counts, so a wrong language label does no harm. The common words of a language are learned: those that
stand in most of its documents. The distance of the words is taken as a share of that of a text without any
common word, so its threshold means the same for every language. Texts below the minimum lengths are not judged
by that histogram. Words and references are counted over every document of a language.

Defined results: null and empty texts have no words and fail the base rule; equal rows get equal
verdicts; a language without one document has no reference; with no reference at all nothing is
rejected by divergence; of words in equally many documents the first by code points counts as more common.
Input columns other than id, text and lang are ignored.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from . import common

SYMBOLS = r"[#*$%&|<>]"
PUNCTUATION = r"[.,;:!?'\"()\-]"
CLASSES = ("spaces", "symbols", "digits", "upper", "punctuation", "rest")

#: words: common words of a language, fewer where `bins` would not hold those of all; languages: those with most documents.
PARAMS = {"min_chars": 200, "min_words": 80, "max_class_distance": 0.25, "max_word_share": 0.85, "words": 20, "bins": 160, "languages": 64}


def common_words(docs: DataFrame, text_col: str = "text", lang_col: str = "lang", params: dict | None = None) -> dict[str, list[str]]:
    """The words that stand in most documents of each language. At most `words` rows a language come to the driver.

    Words are counted by document, so a word repeated in one counts once; the best are taken from parts by hash first.
    """
    p = PARAMS | (params or {})
    own = docs.where(F.col(lang_col).isNotNull()).select(F.col(lang_col).alias("lang"), F.col(text_col).alias("text"))
    langs = sorted(r[0] for r in own.groupBy("lang").count().orderBy(F.desc("count"), "lang").limit(p["languages"]).collect())
    if not langs:
        return {}
    most = min(p["words"], max(4, p["bins"] // len(langs)))
    counts = own.where(F.col("lang").isin(*langs)).select("lang", F.explode(F.array_distinct(common.words_of(common.text_of("text")))).alias("word")).groupBy("lang", "word").agg(F.count("*").alias("n"))
    order = (F.desc("n"), "word")
    parts = counts.withColumn("part", F.pmod(F.xxhash64("word"), F.lit(64))).withColumn("k", F.row_number().over(Window.partitionBy("lang", "part").orderBy(*order))).where(F.col("k") <= most)
    best = parts.withColumn("k", F.row_number().over(Window.partitionBy("lang").orderBy(*order))).where(F.col("k") <= most)
    out: dict[str, list[str]] = {lang: [] for lang in langs}
    for r in best.select("lang", "word").collect():
        out[r[0]].append(r[1])
    return out


def _again(placed: str) -> Column:
    """Positions, in order, of the windows of a hash-sorted column whose hash has an equal neighbour."""
    near = lambda k: F.get(F.col(placed), k)["h"]
    found = F.filter(F.col(placed), lambda x, k: F.coalesce(near(k + 1) == x["h"], F.lit(False)) | F.coalesce(near(k - 1) == x["h"], F.lit(False)))
    return F.sort_array(F.transform(found, lambda x: x["i"]))


def base_features(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", keep: tuple[str, ...] = ()) -> DataFrame:
    """The counts of the base rule with the word list's derivatives; one narrow pass, no shuffle."""
    width = 8
    df = docs.select(id_col, *keep, common.text_of(text_col).alias("_t"))
    df = df.withColumn("_w", common.words_of(F.col("_t")))
    df = df.withColumn("n_words", F.size("_w").cast("long"))
    # windows of 2, 4 and 8 words: each hashes two neighbours of half its width
    df = df.withColumn("_h1", F.when(F.col("n_words") > width, F.transform("_w", lambda w: F.xxhash64(w))))
    for half in (1, 2, 4):
        n = F.size(f"_h{half}") - half
        df = df.withColumn(f"_h{2 * half}", F.zip_with(F.slice(f"_h{half}", 1, n), F.slice(f"_h{half}", half + 1, n), lambda a, b: F.xxhash64(a, b)))
    df = df.withColumn("_h", F.col("_h8"))
    repeats = F.size(F.array_distinct("_h")) < F.size("_h")
    df = df.withColumn("_s", F.when(F.coalesce(repeats, F.lit(False)), F.sort_array(F.transform("_h", lambda h, i: F.struct(h.alias("h"), i.alias("i"))))))
    df = df.withColumn("_p", _again("_s"))
    covered = F.aggregate(F.transform(F.col("_p"), lambda p, k: F.least(F.lit(width), F.coalesce(F.get(F.col("_p"), k + 1), p + width) - p)), F.lit(0), lambda a, x: a + x)
    lines = F.filter(F.split("_t", "\n"), lambda x: x.rlike(r"[^\x20\x09-\x0D]"))
    df = df.withColumn("_l", lines)
    return df.select(
        id_col,
        *keep,
        "_t",
        "_w",
        "n_words",
        F.length(F.array_join("_w", "")).cast("long").alias("word_chars"),
        F.regexp_count("_t", F.lit(SYMBOLS)).cast("long").alias("n_symbols"),
        (F.size("_l") - F.size(F.array_distinct("_l"))).cast("long").alias("n_dup_lines"),
        F.coalesce(covered, F.lit(0)).cast("long").alias("n_repeat_words"),
    )


def histograms(df: DataFrame, bins: list[str]) -> DataFrame:
    """Adds classes (counts in the order of CLASSES) and commons (counts in the order of bins, then all other words)."""
    df = df.withColumns({
        "_n": F.length("_t").cast("long"),
        "_digits": F.regexp_count("_t", F.lit("[0-9]")).cast("long"),
        "_upper": F.regexp_count("_t", F.lit(r"\p{Lu}")).cast("long"),
        "_punct": F.regexp_count("_t", F.lit(PUNCTUATION)).cast("long"),
        "_f": F.filter("_w", lambda w: w.isin(*bins)) if bins else F.array().cast("array<string>"),
    })
    # a sign for each common word, so that counting one is taking its sign out
    sign = {w: chr(48 + i) for i, w in enumerate(bins)}
    coded = F.create_map(*[F.lit(x) for pair in sign.items() for x in pair]) if sign else None
    df = df.withColumn("_c", F.array_join(F.transform("_f", lambda w: F.element_at(coded, w)), "") if sign else F.lit(""))
    n, spaces = F.col("_n"), F.col("_n") - F.col("word_chars")
    rest = n - spaces - F.col("n_symbols") - F.col("_digits") - F.col("_upper") - F.col("_punct")
    counts = [(F.length("_c") - F.length(F.replace("_c", F.lit(sign[w]), F.lit("")))).cast("long") for w in bins]
    return df.withColumns({
        "classes": F.array(spaces, F.col("n_symbols"), F.col("_digits"), F.col("_upper"), F.col("_punct"), rest),
        "commons": F.array(*counts, (F.size("_w") - F.size("_f")).cast("long")),
    }).drop("_n", "_digits", "_upper", "_punct", "_f", "_c", "_t", "_w")


def references(features: DataFrame, lang_col: str, languages: list[str], width: int, min_words: int) -> dict[str, tuple[list[int], list[int]]]:
    """Sums over all documents of each language; at most one row for each comes to the driver."""
    if not languages:
        return {}
    sums = [F.sum(F.get("classes", F.lit(i))).alias(f"c{i}") for i in range(len(CLASSES))]
    sums += [F.sum(F.get("commons", F.lit(i))).alias(f"w{i}") for i in range(width)]
    rows = features.where(F.col(lang_col).isin(*languages) & (F.col("n_words") >= min_words) & ~F.col("base_failed")).groupBy(lang_col).agg(*sums).collect()
    return {r[0]: (list(r[1 : 1 + len(CLASSES)]), list(r[1 + len(CLASSES) :])) for r in rows}


def js_distance(shares: Column, reference: list[int]) -> Column:
    """Distance of shares that add up to 1, or null, from a reference."""
    total = float(sum(reference)) or 1.0
    q = F.lit([x / total for x in reference])

    def term(a: Column, b: Column) -> Column:
        m = (a + b) / 2
        return F.when(a > 0, a * F.log2(a / m)).otherwise(0.0) + F.when(b > 0, b * F.log2(b / m)).otherwise(0.0)

    return F.when(shares.isNotNull(), F.sqrt(F.greatest(F.lit(0.0), F.aggregate(F.zip_with(shares, q, term), F.lit(0.0), lambda a, x: a + x) / 2)))


def judge(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", params: dict | None = None) -> DataFrame:
    """Every row of docs with its counts, distances to the nearest language and verdict."""
    p = PARAMS | (params or {})
    words = common_words(docs, text_col, lang_col, p)
    bins = sorted({w for own in words.values() for w in own})
    df = histograms(base_features(docs, id_col, text_col, (lang_col,)), bins)
    df = df.withColumn("base_failed", (F.col("n_words") < 20) | (100 * F.col("n_repeat_words") > 30 * F.col("n_words")))
    df = common.cut(df, "quality", wide=False)
    refs = references(df, lang_col, list(words), len(bins) + 1, p["min_words"])

    def nearest(col: str, k: int) -> Column:
        each = [js_distance(F.col(col), r[k]) / (F.lit(1.0) if k == 0 else F.nullif(js_distance(F.lit([0.0] * len(bins) + [1.0]), r[k]), F.lit(0.0))) for r in refs.values()]
        return reduce(lambda a, b: F.least(a, b), each) if each else F.lit(None).cast("double")

    sums = {c: F.aggregate(c, F.lit(0).cast("long"), lambda a, x: a + x) for c in ("classes", "commons")}
    df = df.withColumns({"_chars": sums["classes"], "_words": sums["commons"]})
    df = df.withColumns({
        "_cs": F.when(F.col("_chars") >= p["min_chars"], F.transform("classes", lambda c: c / F.col("_chars"))),
        "_ws": F.when(F.col("n_words") >= p["min_words"], F.transform("commons", lambda c: c / F.col("_words"))),
    })
    df = df.withColumns({"class_distance": nearest("_cs", 0), "word_share": nearest("_ws", 1)}).drop("_chars", "_words", "_cs", "_ws")
    good = (F.coalesce(F.col("class_distance"), F.lit(0.0)) <= p["max_class_distance"]) & (F.coalesce(F.col("word_share"), F.lit(0.0)) <= p["max_word_share"])
    return df.withColumn("kept", ~F.col("base_failed") & good)


def op1_quality(spark, sf_dir: str) -> DataFrame:
    return judge(common.table(spark, sf_dir, "documents")).select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")


def _oracle() -> str:
    """The same in DuckDB."""
    p = PARAMS
    counts = lambda pattern: f"len(regexp_extract_all(t, '{pattern}'))"

    def nearest(shares: str, kind: str) -> str:
        term = f"CASE WHEN {shares}[i] > 0 THEN {shares}[i] * log2(2 * {shares}[i] / ({shares}[i] + q[i])) ELSE 0 END + CASE WHEN q[i] > 0 THEN q[i] * log2(2 * q[i] / ({shares}[i] + q[i])) ELSE 0 END"
        return f"(SELECT min(sqrt(greatest(0, (SELECT sum({term}) FROM (SELECT unnest(range(1, len(q) + 1)) AS i)) / 2)) / nullif(far, 0)) FROM refs WHERE kind = '{kind}')"

    far = "CASE WHEN i = len(q) THEN log2(2 / (1 + q[i])) + CASE WHEN q[i] > 0 THEN q[i] * log2(2 * q[i] / (1 + q[i])) ELSE 0 END WHEN q[i] > 0 THEN q[i] ELSE 0 END"

    return rf"""
WITH d AS (SELECT doc_id, lang, coalesce(text, '') AS t FROM documents),
w AS (SELECT *, list_filter(string_split_regex(t, '[\x20\x09-\x0D]+'), lambda x: x <> '') AS ws,
  list_filter(string_split(t, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS ls FROM d),
g AS (SELECT doc_id, unnest(range(1, len(ws) - 6)) AS i, ws FROM w WHERE len(ws) >= 8),
h AS (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, array_to_string(ws[i:i + 7], ' ')) AS k FROM g),
r AS (SELECT doc_id, count(DISTINCT i + j) AS n FROM h, (SELECT unnest(range(8)) AS j) WHERE k > 1 GROUP BY doc_id),
tl AS (SELECT lang FROM d WHERE lang IS NOT NULL GROUP BY lang ORDER BY count(*) DESC, lang LIMIT {p["languages"]}),
k AS (SELECT lang, word, row_number() OVER (PARTITION BY lang ORDER BY count(*) DESC, word) AS k FROM (SELECT lang, unnest(list_distinct(ws)) AS word FROM w WHERE lang IN (SELECT lang FROM tl)) GROUP BY lang, word),
bins AS (SELECT coalesce(list(word ORDER BY word), []) AS bins FROM (SELECT DISTINCT word FROM k WHERE k <= least({p["words"]}, greatest(4, {p["bins"]} // (SELECT count(*) FROM tl))))),
b AS (SELECT w.doc_id, lang, len(ws) AS n_words, length(array_to_string(ws, '')) AS word_chars, {counts(SYMBOLS)} AS n_symbols,
  len(ls) - len(list_distinct(ls)) AS n_dup_lines, coalesce(r.n, 0) AS n_repeat_words, length(t) AS chars,
  {counts("[0-9]")} AS digits, {counts(r"\p{Lu}")} AS upper_n, {counts(PUNCTUATION.replace("'", "''"))} AS punct,
  list_transform(bins, lambda x: len(list_filter(ws, lambda y: y = x))) AS commons
  FROM w LEFT JOIN r USING (doc_id) CROSS JOIN bins),
f AS (SELECT *, n_words < 20 OR 100 * n_repeat_words > 30 * n_words AS base_failed,
  [chars - word_chars, n_symbols, digits, upper_n, punct, chars - (chars - word_chars) - n_symbols - digits - upper_n - punct] AS cs,
  list_append(commons, n_words - list_sum(commons)) AS cw FROM b),
u AS (SELECT lang, 'c' AS kind, unnest(range(1, 7)) AS i, unnest(cs) AS v FROM f WHERE lang IN (SELECT lang FROM tl) AND n_words >= {p["min_words"]} AND NOT base_failed
  UNION ALL SELECT lang, 'w', unnest(range(1, len(cw) + 1)), unnest(cw) FROM f WHERE lang IN (SELECT lang FROM tl) AND n_words >= {p["min_words"]} AND NOT base_failed),
v AS (SELECT lang, kind, i, sum(v) AS v FROM u GROUP BY ALL),
rq AS (SELECT lang, kind, list(v / total ORDER BY i) AS q FROM (SELECT *, sum(v) OVER (PARTITION BY lang, kind) AS total FROM v) GROUP BY lang, kind),
refs AS (SELECT *, CASE WHEN kind = 'c' THEN 1 ELSE sqrt(greatest(0, (SELECT sum({far}) FROM (SELECT unnest(range(1, len(q) + 1)) AS i)) / 2)) END AS far FROM rq),
x AS (SELECT *, CASE WHEN chars >= {p["min_chars"]} THEN list_transform(cs, lambda c: c / chars) END AS pc, CASE WHEN n_words >= {p["min_words"]} THEN list_transform(cw, lambda c: c / n_words) END AS pw FROM f),
z AS (SELECT *, CASE WHEN pc IS NOT NULL THEN {nearest("pc", "c")} END AS dc, CASE WHEN pw IS NOT NULL THEN {nearest("pw", "w")} END AS dw FROM x)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed,
  NOT base_failed AND coalesce(dc, 0) <= {p["max_class_distance"]} AND coalesce(dw, 0) <= {p["max_word_share"]} AS kept FROM z
"""


ORACLE = _oracle()
