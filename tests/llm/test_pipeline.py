"""The pipeline: its stages' effects, against brute force."""

import random

from brute import near_duplicates, shingles
from pyspark.sql import functions as F

import corpus_pipeline
from paretojoin.llm import bpe, common, queries, stages


def test_stages(spark, sf, tmp_path):
    docs = common.table(spark, sf, "documents")
    columns = docs.columns
    first = docs.where("length(text) > 800").first()
    bench = common.table(spark, sf, "benchmark").first().text
    extra = [(10_001, first.text, "en"), (10_002, first.text.replace(" ", "  ", 1), "en"), (10_003, "12345 !!", "en"), (10_004, "the and of " * 5 + bench, "en"), (10_005, None, None)]
    docs = docs.unionByName(spark.createDataFrame([(i, t, x, "s", 1) for i, t, x in extra], docs.schema))
    before = {}
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, docs, sf)
        path = str(tmp_path / name)
        out.write.parquet(path)
        before[name], docs = docs, spark.read.parquet(path)
        if name != "bpe":
            assert docs.columns == columns
    ids = {n: {r.doc_id for r in d.collect()} for n, d in before.items()} | {"end": {r.doc_id for r in docs.collect()}}
    assert {10_003, 10_005} & ids["line_dedup"] == set() and {10_001, 10_002, 10_004} <= ids["line_dedup"]
    want = near_duplicates([(r.doc_id, r.text) for r in before["near_dedup"].collect()])
    assert ids["decontamination"] == {i for i, (_, c) in want.items() if c == i}
    assert 10_004 not in ids["bpe"] and 10_001 not in ids["bpe"]
    assert ids["end"] == ids["bpe"] and len(ids["end"]) > 100
    own = bpe.Tokenizer(open(bpe.default_vocabulary(), encoding="utf-8").read(), 10**6, 10**6)
    texts = {r.doc_id: r.text for r in before["bpe"].collect()}
    for r in docs.limit(20).collect():
        assert own.decode(r.tokens) == texts[r.doc_id] and r.n_tokens == len(r.tokens)


def test_near_dedup_links_at_80(spark, sf):
    rnd = random.Random(7)
    rows, want = [], set()
    for i in range(40):
        words = [f"{rnd.choice('abcdefgh')}{rnd.randrange(10**6)}" for _ in range(104)]
        copy = list(words)
        for k in range(2 + i % 3):  # each changed word changes five of 100 shingles: 0.82, 0.74, 0.67
            copy[10 + 12 * k] = f"other{k}"
        rows += [(2 * i, " ".join(words)), (2 * i + 1, " ".join(copy))]
        a, b = (shingles(x) for _, x in rows[-2:])
        want |= {2 * i} | ({2 * i + 1} if 100 * len(a & b) < 80 * len(a | b) else set())
    assert 40 < len(want) < 80
    got = stages.near_dedup(spark, spark.createDataFrame(rows, "doc_id long, text string"), sf)
    assert {r.doc_id for r in got.collect()} == want


def test_empty_tables(spark, sf):
    docs = common.table(spark, sf, "documents").limit(0)
    for _, stage in corpus_pipeline.STAGES:
        docs = stage(spark, docs, sf)
        assert docs.count() == 0


def test_registry(spark, sf):
    assert sorted(int(q[2:].split("_")[0]) for q in queries.QUERIES if q.startswith("op")) == list(range(1, 11))
    docs = common.table(spark, sf, "documents").count()
    for q in ("op1_quality", "op3_secrets", "op7_line_templates", "op9_near_duplicates", "op10_surrogates"):
        out = queries.QUERIES[q](spark, sf)
        assert out.count() == docs and out.select(F.col("doc_id")).distinct().count() == docs
    assert queries.QUERIES["op6_decontaminate"](spark, sf).count() > 0
