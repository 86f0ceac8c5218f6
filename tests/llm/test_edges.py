"""Odd rows and columns in every operator and every stage: nulls, empty and very long texts, ties, repeated rows, clashing names."""

import json
import math
import random

import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from paretojoin.llm import bpe, common, decontaminate, langid, line_templates, minhash, quality, secrets_scan, stages, surrogates, url_rules, warc

LONG = " ".join(f"the and {w}" for w in (f"of{k % 97}" for k in range(120_000)))
ROWS = [(None, None), (None, "the and of it"), (None, "the and of it"), (1, ""), (2, " \n\t "), (3, LONG), (3, LONG), (4, "the and of it " * 4), (4, "the and of it " * 4), (5, "x" * 300_000), (6, "\u0000 é 😀 ﬁ\n\n\nthe and of"), (7, None)]
CLASH = ["id", "n", "h", "leaf", "score", "key", "sig", "kept", "rule", "host", "lang_pred", "n_dropped", "n_entities", "component_id", "tokens", "_row", "_new", "_had", "_t", "_w", "base", "weak", "row_key", "th", "value"]


@pytest.fixture(scope="module")
def odd(spark):
    df = spark.createDataFrame(ROWS, "doc_id long, text string")
    return df.withColumns({"lang": F.lit("en"), **{c: F.lit(1) for c in CLASH}})


OPERATORS = {
    "quality": lambda d: quality.judge(d),
    "secrets": lambda d: secrets_scan.scan(d),
    "language": lambda d: langid.predict(d, langid.fit(d)),
    "templates": lambda d: line_templates.drop_templates(d),
    "bpe": lambda d: bpe.round_trip(d, bpe.default_vocabulary()),
    "near": lambda d: minhash.near_duplicates(d),
    "surrogates": lambda d: surrogates.replace(d, "k"),
}


@pytest.mark.parametrize("name", OPERATORS)
def test_one_row_for_each_row(odd, name):
    out = OPERATORS[name](odd)
    got = sorted(str(r.doc_id) for r in out.select("doc_id").collect())
    assert got == sorted(str(i) for i, _ in ROWS)
    low = [c.lower() for c in out.columns]
    assert len(set(low)) == len(low)
    # equal rows get equal results
    seen = {}
    for r in out.drop("row_key").collect():
        if r.doc_id in (3, 4):
            seen.setdefault(r.doc_id, set()).add(repr(r))
    assert all(len(v) == 1 for v in seen.values())
    assert OPERATORS[name](odd.limit(0)).count() == 0


def test_kept_columns(odd):
    for out, own in ((langid.predict(odd, langid.fit(odd)), {"lang_pred", "score"}), (line_templates.drop_templates(odd), {"n_dropped"}), (surrogates.replace(odd, "k"), {"n_entities"})):
        assert set(out.columns) == set(odd.columns) | own
        other = [c for c in odd.columns if c not in own and c != "text"]
        assert out.select(*other).exceptAll(odd.select(*other)).count() == 0


def test_pages(spark, tmp_path):
    rows = [(None, None, None), (None, "http://a.net/", "x"), (1, "http://a.net/" + "p/" * 50_000, LONG), (1, "http://a.net/" + "p/" * 50_000, LONG), (2, "://", ""), (3, "", "y" * 2000), (4, "u", "y" * 2000)]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string").withColumns({c: F.lit(1) for c in (*CLASH, "path", "verdict", "bytes", "same", "first")})
    marks = pages.select("page_id", F.lit(True).alias("bad"))
    out = url_rules.judge(pages, marks)
    assert sorted(str(r.page_id) for r in out.collect()) == sorted(str(r[0]) for r in rows) and len(set(out.columns)) == len(out.columns)
    read = warc.capture_history(pages, str(tmp_path / "w")).collect()
    assert sorted(str(r.page_id) for r in read) == sorted(str(r[0]) for r in rows)
    assert {(r.page_id, r.record_type, r.refers_to) for r in read if r.page_id in (3, 4)} == {(4, "response", None), (3, "revisit", 4)}


@pytest.mark.parametrize("k", range(5))
def test_stages_take_odd_rows(spark, sf, odd, k):
    name, stage = corpus_pipeline.STAGES[k]
    own = common.table(spark, sf, "documents").withColumn("doc_id", F.col("doc_id") + 1000)
    docs = own.unionByName(odd.select("doc_id", "text", "lang", F.lit("s").alias("source"), F.length("text").cast("long").alias("n_chars")))
    docs = docs.withColumns({c: F.lit(1) for c in ("_had", "had", "gone", "h", "n_dropped", "kept", "id")})
    out = stage(spark, docs, sf)
    rows = out.collect()
    if name != "bpe":
        assert out.columns == docs.columns
    left = [r for r in rows if r.doc_id is None or r.doc_id < 8]
    ids = [r.doc_id for r in left]
    assert ids.count(3) in (0, 2) and ids.count(4) in (0, 2)  # rows that repeat an id go or stay together
    if name == "bpe":
        assert len(rows) == docs.count()
    if name == "near_dedup":
        assert ids.count(None) == 3 and 7 in ids and {1, 2} <= set(ids)
    if name == "decontamination":
        assert ids.count(None) == 3 and {1, 2, 7} <= set(ids)
    if name == "language_id":
        assert not {1, 2, 7} & set(ids)
    if name == "line_dedup":
        assert ids.count(7) == 1 and ids.count(3) == 2
    empty = stage(spark, docs.limit(0), sf)
    assert empty.count() == 0


def test_stages_keep_clean_documents(spark, sf):
    """Documents in one learned language, without a copy, a shared line or a test item, pass all stages as they are."""
    rnd = random.Random(2)
    own = [r.text for r in common.table(spark, sf, "documents").where("lang = 'en' and length(text) > 600").limit(30).collect()]
    words = [w for t in own for w in t.split() if w.isalpha()]
    clean = [(5_000 + i, ". ".join(" ".join(rnd.choices(words, k=12)) for _ in range(8))) for i in range(40)]
    docs = common.table(spark, sf, "documents")
    docs = docs.unionByName(spark.createDataFrame([(i, t, "en", "s", len(t)) for i, t in clean], docs.schema))
    for _, stage in corpus_pipeline.STAGES[:-1]:
        docs = common.cut(stage(spark, docs, sf), "test-stage")
    left = {r.doc_id: r.text for r in docs.where("doc_id >= 5000").collect()}
    assert left == dict(clean)


def test_modest_batches(spark):
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(name)
    for given, want in (("10000", "2000"), ("100", "100"), ("-1", "2000")):
        spark.conf.set(name, given)
        stages.modest(spark)
        assert spark.conf.get(name) == want
    spark.conf.set(name, before)


def test_other_tokenizers_are_refused():
    spec = open(bpe.default_vocabulary(), encoding="utf-8").read()
    for change in (lambda j: j["added_tokens"][0].update(lstrip=True), lambda j: j.update(normalizer={"type": "NFC"}), lambda j: j["pre_tokenizer"].update(add_prefix_space=True), lambda j: j["model"].update(ignore_merges=True)):
        j = json.loads(spec)
        change(j)
        with pytest.raises(ValueError):
            bpe.Tokenizer(json.dumps(j), 10, 10)
    j = json.loads(spec)
    j["added_tokens"].append({"id": 50257, "content": "[END]", "special": True})
    assert bpe.Tokenizer(json.dumps(j), 1000, 1000).encode("a[END]b") == [64, 50257, 65]


def words(text):
    out, word = [], ""
    for c in text:
        if c.isalnum():
            word += c.lower() if len(c.lower()) == 1 else c
        elif word:
            out, word = [*out, word], ""
    return [*out, word] if word else out


def contaminated(docs, items, p):
    """Every passage against every unit, BM25 term by term; then shares of shingles."""
    p = decontaminate.PARAMS | p
    half = p["window"] // 2
    units = []
    for item, q, a in items:
        w = words(f"{q}\n{a}")
        n = math.ceil(len(w) / half)
        at = 0
        for k in range(n):
            size = len(w) // n + (k < len(w) % n)
            units.append((item, w[at : at + size]))
            at += size
    mean = sum(len(u) for _, u in units) / len(units)
    holds = {}
    for _, u in units:
        for t in set(u):
            holds[t] = holds.get(t, 0) + 1
    idf = {t: math.log1p((len(units) - n + 0.5) / (n + 0.5)) for t, n in holds.items()}
    weight = [{t: idf[t] * u.count(t) * (p["k1"] + 1) / (u.count(t) + p["k1"] * (1 - p["b"] + p["b"] * len(u) / mean)) for t in set(u)} for _, u in units]
    grams = lambda w, k: {tuple(w[i : i + k]) for i in range(len(w) - k + 1)}
    out = set()
    for i, text in docs:
        w = words(text or "")
        passages = [w[a : a + p["window"]] for a in range(0, max(1, len(w) - half), half)] if w else []
        for (item, _), own in zip(units, weight):
            total = sum(own.values())
            if any(sum(x for t, x in own.items() if t in s) >= p["share"] * total for s in map(set, passages)):
                _, q, a = next(x for x in items if x[0] == item)
                held = []
                for part in (words(q), words(a)):
                    k = min(p["width"], len(part))
                    held.append(not part or len(grams(part, k) & grams(w, k)) >= p["overlap"] * len(grams(part, k)) - 1e-9)
                if all(held):
                    out.add((i, item))
    return out


def test_decontamination_by_brute_force(spark, sf):
    rnd = random.Random(5)
    items = [(r.item_id, *decontaminate.question_answer(r.text)) for r in common.table(spark, sf, "benchmark").limit(40).collect()]
    texts = [r.text for r in common.table(spark, sf, "documents").limit(60).collect() if r.text]
    docs = []
    for k in range(120):
        own = rnd.choice(texts).split()[: rnd.randint(0, 300)]
        _, q, a = rnd.choice(items)
        planted = f"{q} {a}".split()
        for _ in range(rnd.choice([0, 0, 1, 2, len(planted) // 8, len(planted) // 4])):
            planted[rnd.randrange(len(planted))] = rnd.choice(own or ["z"])
        planted = planted[: rnd.choice([len(planted), len(planted), len(planted) * 3 // 4])]
        at = rnd.randint(0, len(own))
        docs.append((k, " ".join(own[:at] + planted + own[at:])))
    docs += [(500, ""), (501, None), (502, docs[0][1])]
    got = decontaminate.contaminated(spark.createDataFrame(docs, "doc_id long, text string"), common.table(spark, sf, "benchmark").limit(40))
    want = contaminated(docs, items, {})
    assert {(r.doc_id, r.item_id) for r in got.collect()} == want
    assert 30 < len({i for i, _ in want}) < 115
