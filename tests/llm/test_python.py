"""URL rules, language, WARC, decontamination, templates, BPE, near duplicates."""

import hashlib
import itertools
import random

import numpy as np
import pytest
from brute import near_duplicates, url
from pyspark.sql import functions as F

from paretojoin.llm import bpe, common, decontaminate, langid, line_templates, minhash, url_rules, warc, wordhash


def test_url_parts_and_rules(spark, sf):
    urls = ["http://A.example.NET/en/x?q#f", "https://example.com/de", "https://m.example.com/de/1", "x://org/fr/", "nothing", None, "a://b?c/d", "a://Ä.org#/fr/", "a://notnet/x", "h://net", "h://net/", "a://u@h.net:80/p/../q\n/r", "b://x.org/fr/a://net/"]
    df = spark.createDataFrame([(i, u) for i, u in enumerate(urls)] + [(None, "http://a.net/")] * 2, "page_id long, url string").withColumn("verdict", F.lit(0))
    df = df.unionByName(common.table(spark, sf, "pages").select((F.col("page_id") + 100).alias("page_id"), "url").withColumn("verdict", F.lit(0)))
    texts = {r.page_id: r.url for r in df.collect()}
    got = url_rules.judge(df, None).collect()
    assert len(got) == df.count()
    for r in got:
        host, path, rule, verdict = url(texts[r.page_id])
        assert (r.host, r.path, r.rule) == (host, path, rule) and r.verdict == (verdict or "allow")


def mined(rows, p):
    """All sets of up to max_rule tokens that are frequent among bad URLs and confident among all, less those with a smaller one inside."""
    p = url_rules.PARAMS | p
    rows = [(frozenset(t), bad) for t, bad in rows if t]
    n_bad = sum(bad for _, bad in rows)
    least = max(p["min_count"], p["min_support"] * n_bad)
    counts = {}
    for t, bad in rows:
        if bad:
            for k in range(1, p["max_rule"] + 1):
                for c in itertools.combinations(sorted(t), k):
                    counts[c] = counts.get(c, 0) + 1
    good = {}
    for c, n in counts.items():
        n_all = sum(set(c) <= t for t, _ in rows)
        if n >= least and n / n_all >= p["min_confidence"]:
            good[c] = (n / len(rows), n / n_all)
    small = {c for c in good if not any(set(d) < set(c) for k in range(1, len(c)) for d in itertools.combinations(c, k) if d in good)}
    return good, small


def labelled_of(df):
    host, path = url_rules.url_parts(F.col("url"))
    return df.select(url_rules.tokens(host, path).alias("tokens"), F.xxhash64("page_id").alias("key"), "bad")


def test_mined_rules(spark):
    rnd = random.Random(0)
    rows = []
    for i in range(400):
        bad = i % 8 == 0
        host = "shop.ads.com" if bad else rnd.choice(["shop.good.com", "ads.fine.org", "news.site.com"])
        rows.append((i, f"http://{host}/p{rnd.randrange(3)}/{i}", bad))
    # long slugs: what tells them apart stands at their ends, and all tokens are frequent
    for i in range(60):
        bad = i % 3 == 0
        rows.append((500 + i, "http://blog.org/" + "-".join(f"w{k}" for k in range(16)) + ("-casino-spins" if bad else rnd.choice(["-casino", "-spins"])), bad))
    df = spark.createDataFrame([(*r, "clash") for r in rows], "page_id long, url string, bad boolean, host string")
    labelled = labelled_of(df)
    want, least = mined([(r.tokens, r.bad) for r in labelled.collect()], {})
    rules = url_rules.mine(labelled)
    got = {tuple(r.tokens): (r.support, r.confidence) for r in rules.collect()}
    assert got.keys() == want.keys() and all(abs(x - y) < 1e-9 for k in got for x, y in zip(got[k], want[k]))
    small = {tuple(r.tokens) for r in url_rules.minimal(rules).collect()}
    assert small == least and {("h:ads", "h:shop"), ("p:casino", "p:spins")} <= small
    more = [(1000, "http://shop.ads.com/other", None), (1001, "http://x.org/a/b/c/d/e/f/g/h/i/j/k/l/m/n-spins/o/casino", None), (None, "http://shop.ads.com/", None), (1003, None, None), (1000, "http://shop.ads.com/other", None)]
    pages = df.unionByName(spark.createDataFrame([(*r, "") for r in more], df.schema)).withColumnRenamed("page_id", "key")
    for params in ({}, {"max_broadcast": 0}):
        out = url_rules.judge(pages, df.select(F.col("page_id").alias("key"), "bad"), id_col="key", params=params).collect()
        assert len(out) == len(rows) + len(more)
        verdict = {r.key: r.verdict for r in out}
        assert {verdict[k] for k in (1000, 1001, None)} == {"block"} and verdict[1003] == "allow"
        assert all((verdict[i] == "block") == bad for i, _, bad in rows)
    assert url_rules.judge(pages.limit(0), df.select(F.col("page_id").alias("key"), "bad"), id_col="key").count() == 0
    assert url_rules.mine(labelled.limit(0)).count() == 0 and url_rules.mine(labelled.where("not bad")).count() == 0


def test_many_frequent_tokens_are_mined_in_baskets(spark):
    items = spark.createDataFrame([([f"t{k:02}" for k in range(25)],), (["a"],), ([f"u{k}" for k in range(9)],)], "items array<string>")
    for row in items.select("items", url_rules.baskets(F.col("items"), 9, 3).alias("b")).collect():
        assert all(len(b) <= 9 for b in row.b) and {c for b in row.b for c in itertools.combinations(sorted(b), 3)} == set(itertools.combinations(row.items, 3)) if len(row.items) > 2 else row.b == [row.items]
    urls = [(i, "http://a.b/" + "/".join(f"s{k}" for k in range(40)), True) for i in range(200)]  # once ran without end
    rules = url_rules.minimal(url_rules.mine(labelled_of(spark.createDataFrame(urls, "page_id long, url string, bad boolean"))))
    assert rules.count() == 42 and rules.where(F.size("tokens") > 1).count() == 0


def test_labels_by_path(spark, sf):
    pages = spark.createDataFrame([(1, "http://a.b/en/7?x"), (2, "http://a.b/en/7.html#t"), (3, "http://a.b/8/"), (4, "http://a.b/x9"), (5, None), (None, "http://a.b/8"), (6, "http://a.b/99999999999999999999")], "page_id long, url string")
    labels = spark.createDataFrame([(7, 1, 0), (7, 0, 0), (8, 1, 0), (9, 0, 1), (None, 0, 0), (1, 0, 1)], "doc_id long, quality int, toxic int")
    assert sorted((r.page_id or 0, r.bad) for r in url_rules.labels_by_path(pages, labels).collect()) == [(0, False), (1, True), (2, True), (3, False)]
    own, docs = common.table(spark, sf, "pages"), common.table(spark, sf, "documents")
    named = url_rules.labels_by_path(own, docs.select("doc_id", F.lit(1).alias("quality"), F.lit(0).alias("toxic")))
    assert named.count() == own.count()  # every page names its document
    assert url_rules.op2_url_rules(spark, sf).count() == own.count()


@pytest.fixture(scope="module")
def model(spark, sf):
    return langid.fit(common.table(spark, sf, "documents"))


def test_unlearned_languages_are_rejected(spark, sf, model):
    own = [r.text for r in common.table(spark, sf, "documents").where("length(text) > 200").limit(40).collect()]
    foreign = [
        "Вчера вечером мы долго гуляли по берегу реки и говорили о погоде",  # a script that nothing learned uses
        "Eilen illalla kävelimme pitkään joen rannalla ja puhuimme säästä sekä tulevasta kesästä",
        "Wczoraj wieczorem długo spacerowaliśmy brzegiem rzeki i rozmawialiśmy o pogodzie",
        "昨日の夜は川のそばを長く歩きました",
        own[0][:40] + " Вчера вечером мы долго гуляли по берегу реки и говорили о погоде",
        "123 ?!",
    ]
    df = spark.createDataFrame(list(enumerate(own + foreign)) + [(None, None)], "doc_id long, text string")
    assert {r.doc_id for r in langid.identified(df, model).collect()} == set(range(len(own)))


def viterbi(score, penalty):
    best = score[0].copy()
    for row in score[1:]:
        best = np.maximum(best, best.max() - penalty) + row
    return best.max()


def test_language(spark, sf, model):
    docs = common.table(spark, sf, "documents")
    out = langid.predict(docs, model).where(langid.held_out("doc_id") & (F.length("text") > 100))
    assert out.agg(F.avg((F.col("lang") == F.col("lang_pred")).cast("int"))).first()[0] > 0.97
    odd = spark.createDataFrame([(1, None), (2, ""), (3, "123 ?!"), (None, "the of and"), (None, "the of and"), (5, "Ж")], "doc_id long, text string")
    got = langid.predict(odd, model).collect()
    assert [(r.lang_pred, r.score) for r in got[:3]] == [("und", 0.0)] * 3 and got[3].lang_pred == "en" and got[3] == got[4]
    assert langid.op4_language(spark, sf).count() == docs.count()
    empty = langid.fit(docs.limit(0))
    assert empty.langs == [] and {r.lang_pred for r in langid.predict(odd, empty).collect()} == {"und"}


def test_any_number_of_documents_trains(spark, sf):
    docs = common.table(spark, sf, "documents")
    assert langid.shares({"a": 10**12, "b": 5, "c": 10**12}, 20_005) == {"a": 10_000 / 10**12, "b": 1.0, "c": 10_000 / 10**12}
    ids = spark.range(400_000)
    for share in (1e-4, 0.3, 0.9999999999):
        n = ids.where(langid.chosen(F.col("id"), F.lit(share))).count()
        assert abs(n - share * 400_000) < 6 * (share * 400_000) ** 0.5 + 1
    # shares that no table here can be thinned by: the bound on the hash stays above zero and in proportion
    for n in (10**12, 10**14):
        bound = spark.range(1).select((F.lit(20_000 / n) * F.lit(2.0**63)).cast("long").alias("b")).first().b
        assert abs(bound - 20_000 * 2**63 // n) <= 2
    few = langid.fit(docs, max_train=40)
    assert few.langs == sorted({r.lang for r in docs.select("lang").distinct().collect() if r.lang})
    rare = langid.fit(docs, counts={x: 10**12 for x in few.langs[1:]} | {few.langs[0]: 5})
    assert rare.langs == few.langs[:1]


def plain_label(model, text, penalty):
    """The whole prediction in plain Python: words, scores letter by letter, a path through the languages, letters counted."""
    low, script = langid.tables()
    words, at = [], []
    for i, c in enumerate(text):
        if low[ord(c)]:
            at.append(i)
        elif at:
            words, at = [*words, at], []
    words += [at] if at else []
    if not words:
        return "und", 0.0
    table = model.table
    scores = []
    for w in words:
        score = np.zeros(len(model.langs), np.int64)
        letters = np.zeros(len(model.langs), np.int64)
        for i in w:
            own = "".join(text[j] if 0 <= j < len(text) else " " for j in (i - 1, i, i + 1))
            bucket, places, _ = langid.trigrams(np.array([ord(c) for c in own], np.uint32))
            score += table[bucket[places.tolist().index(1)]]
            letters += model.allowed[script[low[ord(text[i])]]]
        ok = 2 * letters >= len(w) if len({script[low[ord(text[i])]] for i in w}) > 1 else letters == len(w)
        if not ok.any():
            score[:] = 0
        else:
            score = np.where(ok, score, min(0, *np.where(ok, 0, score)) - 40 * langid.SCALE) if not ok.all() else score
        scores.append(score)
    best, back = scores[0].copy(), []
    for row in scores[1:]:
        come = [k if best[k] >= best.max() - penalty else int(best.argmax()) for k in range(len(row))]
        back.append(come)
        best = np.array([max(best[k], best.max() - penalty) for k in range(len(row))]) + row
    path = [int(best.argmax())]
    for come in reversed(back):
        path.append(come[path[-1]])
    weight = np.zeros(len(model.langs))
    for k, w in zip(reversed(path), words):
        weight[k] += len(w)
    return model.langs[int(weight.argmax())], weight.max() / weight.sum()


def test_predictions_by_brute_force(spark, sf, model):
    rnd = random.Random(3)
    texts = [r.text[:400] for r in common.table(spark, sf, "documents").limit(40).collect() if r.text]
    mixed = [" ".join(rnd.choice(texts)[rnd.randrange(50) :][: rnd.randint(5, 200)] for _ in range(rnd.randint(1, 4))) for _ in range(60)]
    mixed += ["Привет the of and", "аndа theм οf", "α", "Ж the", "the ЖЖЖ and of", "wordж" * 3]
    df = spark.createDataFrame([(i, t, "x", 1) for i, t in enumerate(mixed)], "doc_id long, text string, lang_pred string, word long")
    got = langid.predict(df, model)
    assert got.columns == ["doc_id", "text", "word", "lang_pred", "score"]
    for r in got.collect():
        lang, share = plain_label(model, mixed[r.doc_id], 12 * langid.SCALE)
        assert (r.lang_pred, round(r.score, 9)) == (lang, round(share, 9))


def test_viterbi_is_best(spark, sf, model):
    rnd = random.Random(0)
    texts = [r.text for r in common.table(spark, sf, "documents").limit(50).collect()]
    mixed = [" ".join(" ".join(rnd.choice(texts).split()[: rnd.randint(1, 60)]) for _ in range(rnd.randint(1, 5))) for _ in range(60)] + [""]
    penalty = 12 * langid.SCALE
    doc, letters, label = model.label(mixed, penalty)
    owner, _, score = model.word_scores(*langid.code_points(mixed))
    for i in range(len(mixed)):
        at = np.flatnonzero(owner == i)
        if len(at):
            got = score[at][np.arange(len(at)), label[at]].sum() - penalty * (np.diff(label[at]) != 0).sum()
            assert got == viterbi(score[at], penalty)
    de, fr = (next(r.text for r in common.table(spark, sf, "documents").where(f"lang = '{x}' and length(text) > 300").collect())[:200] for x in ("de", "fr"))
    found = langid.spans(model, de + " " + fr, penalty)
    assert [x[2] for x in found] == ["de", "fr"] and abs(found[0][1] - len(de)) < 15


def test_loser_tree():
    rnd = random.Random(0)
    for _ in range(200):
        runs = [sorted(rnd.randint(0, 9) for _ in range(rnd.randint(0, 6))) for _ in range(rnd.randint(0, 7))]
        assert list(warc.LoserTree(runs)) == sorted(sum(runs, []))


def test_warc(spark, tmp_path):
    rows = [(1, "http://a.B/x", None), (None, None, "x" * 1200), (2, "http://a.b/y\n z", "x" * 1200), (2, "http://a.b/y", "x" * 1200), (3, "u", "é" * 600), (4, "u", "é" * 600 + "\r\n\r\nWARC/1.1\r\n"), (0, "", "é" * 600), (7, "http://z.a/", "y" * 999), (8, "http://z.a/", "y" * 999)]
    df = spark.createDataFrame(rows, "page_id long, url string, html string").withColumn("value", F.lit(0))
    got = warc.capture_history(df, str(tmp_path / "w"), {"records_per_file": 2, "rows_per_range": 3}).collect()
    assert len(got) == len(rows)
    keys = [(r.url_key, r.stamp) for r in got]
    assert keys == sorted(keys)
    size = lambda h: len((h or "").encode())
    assert sorted((r.page_id or -1, r.payload_bytes, r.payload_digest) for r in got) == sorted((i or -1 if i is not None else -1, size(h), hashlib.sha1((h or "").encode()).hexdigest()) if i else (-1, size(h), hashlib.sha1((h or "").encode()).hexdigest()) for i, _, h in rows)
    kinds = {(r.page_id, r.record_type, r.refers_to) for r in got}
    assert {(0, "revisit", 3), (3, "response", None), (None, "revisit", 2), (2, "response", None), (7, "response", None), (8, "response", None)} <= kinds
    assert warc.capture_history(df.limit(0)).count() == 0
    same = {(r.page_id, r.payload_digest, r.record_type, r.refers_to) for r in got}
    for k, params in enumerate(({"large_bytes": 1100, "large_per_file": 1}, {"compression": "none", "records_per_file": 3, "rows_per_range": 5})):
        path = tmp_path / f"v{k}"
        again = warc.capture_history(df, str(path), {"rows_per_range": 4} | params).collect()
        assert {(r.page_id, r.payload_digest, r.record_type, r.refers_to) for r in again} == same
        assert [(r.url_key, r.stamp) for r in again] == sorted((r.url_key, r.stamp) for r in again)
    for r in again:  # without compression a record can be sought
        with open(r.path.removeprefix("file:"), "rb") as f:
            f.seek(r.offset)
            assert f.read(r.length).startswith(b"WARC/1.1") and r.length > 0


def test_warc_takes_any_id(spark, tmp_path):
    ids = [0, -1, 10**13, 2**62, 2**63 - 1, 2**63 - 2, -(2**63), 2**53 + 1]
    rows = [(i, f"http://a.b/{i}", ("x" * 1500 if i > 0 else "y")) for i in ids] + [(None, None, None)]
    got = warc.capture_history(spark.createDataFrame(rows, "page_id long, url string, html string"), str(tmp_path / "w"), {"records_per_file": 2, "rows_per_range": 3}).collect()
    assert sorted((r.page_id for r in got), key=lambda i: (i is None, i)) == [*sorted(ids), None]
    assert {r.page_id for r in got if r.refers_to == 2**63 - 1} == {i for i in ids if i > 0 and i != 2**63 - 1}


def test_block_max_wand_and_screen(spark, sf):
    items = [(r.item_id, *decontaminate.question_answer(r.text)) for r in common.table(spark, sf, "benchmark").collect()]
    index = decontaminate.Index(items, dict(decontaminate.PARAMS))
    rnd = random.Random(1)
    n = len(index.terms)
    for _ in range(200):
        query = set(rnd.sample(range(n), min(n, rnd.choice([3, 20, 200]))))
        if rnd.random() < 0.7:
            own = [t for t in range(n) if rnd.randrange(len(index.item_of)) in index.lists[t][0]]
            u = rnd.randrange(len(index.item_of))
            own = [t for t in range(n) if u in index.lists[t][0]]
            query |= set(rnd.sample(own, int(len(own) * rnd.choice([0.5, 0.7, 1]))))
        score = np.zeros(len(index.item_of))
        for t in query:
            for u, x in zip(*index.lists[t][:2]):
                score[u] += x
        assert {u for u, _ in index.search(sorted(query))} == set(np.flatnonzero(score >= 1 - 1e-9).tolist())
        if (score >= 1).any():
            assert len(index.promising(np.array(sorted(query)), np.zeros(len(query), np.int64)))


def test_decontamination(spark, sf):
    bench = common.table(spark, sf, "benchmark")
    item = bench.orderBy(F.desc(F.length("text"))).first()
    words = item.text.split()
    near = list(words)
    near[3] = "changed"
    filler = " ".join(f"filler{i}" for i in range(500))
    rows = [(1, filler + " " + item.text.upper() + " " + filler), (2, filler + " " + " ".join(near)), (3, filler), (4, None), (5, ""), (6, " ".join(words[: len(words) // 3])), (None, item.text), (8, filler * 40 + " " + item.text)]
    docs = spark.createDataFrame(rows, "doc_id long, text string").withColumn("item_id", F.lit("clash"))
    docs = docs.withColumnRenamed("item_id", "score")
    got = {r.doc_id for r in decontaminate.contaminated(docs, bench).where(F.col("item_id") == item.item_id).collect()}
    assert got == {1, 2, None, 8}
    assert {r.doc_id for r in decontaminate.clean(docs, bench).collect()} == {3, 4, 5, 6}
    assert {r.doc_id for r in decontaminate.clean(docs, bench, params={"max_items": 7}).collect()} == {3, 4, 5, 6}
    assert decontaminate.clean(docs, bench.limit(0)).count() == 8 and decontaminate.contaminated(docs.limit(0), bench).count() == 0
    qa = spark.createDataFrame([(1, "What is the very long name of this one thing?", "It is a quite unusual answer text")], "item_id long, text string, answer string")
    both = spark.createDataFrame([(1, "What is the very long name of this one thing? It is a quite unusual answer text"), (2, "What is the very long name of this one thing? Nobody will ever say")], "doc_id long, text string")
    assert {r.doc_id for r in decontaminate.contaminated(both, qa, answer_col="answer").collect()} == {1}


def test_line_templates(spark, sf):
    rows = [(i, f"user {i} logged in at {i}:00 from host{i}\nown words here w{chr(97 + i)} x{chr(97 + i) * 2} y{chr(97 + i) * 3} z") for i in range(8)] + [(20, None), (21, ""), (None, "user 7 logged in at 9 from q1"), (22, "a b\na b"), (23, "x y z\n" * 9)]
    df = spark.createDataFrame(rows, "doc_id long, text string").withColumn("leaf", F.lit(1))
    for params in ({}, {"max_broadcast": 0}, {"max_leaf": 2}):
        got = {r.doc_id: r for r in line_templates.drop_templates(df, params=params).collect()}
        assert got[0].text == rows[0][1] and all(got[i].text == rows[i][1].split("\n")[1] for i in range(1, 8))
        assert got[20].text is None and got[21].text == "" and got[None].text == "" and got[22].n_dropped == got[23].n_dropped == 0
    assert line_templates.drop_templates(df.limit(0)).count() == 0
    assert line_templates.templates(["a b c d", "a b c e", "x y z w", f"a b {line_templates.WILD} d"], 0.7) == [0, 0, 2, 0]
    docs = common.table(spark, sf, "documents").select("doc_id", "text")
    texts = {r.doc_id: r.text for r in docs.collect()}
    where = {}
    for i, t in texts.items():
        for x in set(t.split("\n")):
            where.setdefault(x, []).append(i)
    for r in line_templates.drop_templates(docs).collect():
        left = r.text.split("\n")
        for x, ids in where.items():
            if len(ids) >= 5 and len(x.split()) >= 3 and r.doc_id in ids:
                assert (x in left) <= (r.doc_id == min(ids))


def dropped(rows, p):
    """The template tree in plain Python: leaves, leaders in order of frequency and text, documents counted, all but the first lose the line."""
    p = line_templates.PARAMS | p
    leaves, least_of = {}, {}
    for number, (_, text) in enumerate(rows):
        for leaf, h, line, _, least in line_templates.lines_of(text, p):
            leaves.setdefault(leaf, {}).setdefault(line, set()).add(number)
            least_of[leaf] = least
    first = {}
    for leaf, lines in leaves.items():
        leaders = []
        groups = {}
        for line in sorted(lines, key=lambda x: (-len(lines[x]), x)):
            tokens = line.split(" ")
            fits = lambda head: len(head) == len(tokens) and sum(x == y or line_templates.WILD in (x, y) for x, y in zip(head, tokens)) / len(tokens) >= p["similarity"]
            lead = next((h for h in leaders if fits(h.split(" "))), None)
            if lead is None:
                lead = line
                leaders.append(line)
            groups.setdefault(lead, []).append(line)
        for own in groups.values():
            numbers = set().union(*(lines[x] for x in own))
            docs = {rows[k][0] for k in numbers} - {None}
            if len(docs) + sum(rows[k][0] is None for k in numbers) >= least_of[leaf]:
                for x in own:
                    first[x, leaf] = min(docs, default=None)
    keep = {}
    for (line, _), doc in first.items():
        keep[line] = doc if line not in keep else keep[line] if doc is None else doc if keep[line] is None else min(doc, keep[line])
    out = []
    for i, text in rows:
        gone = {n for _, _, line, n, _ in line_templates.lines_of(text, p) if line in keep and (i is None or keep[line] != i)}
        out.append(None if text is None else "\n".join(x for n, x in enumerate(text.split("\n")) if n not in gone))
    return out


def test_templates_by_brute_force(spark, sf):
    rnd = random.Random(4)
    rows = [(i, f"Posted in forum name{'abcdefghij'[i % 10]}{'abcdefghij'[i // 10]}x") for i in range(60)]
    rows += [(100 + i, "one of the " + " ".join(rnd.choice("pqr") for _ in range(6)) + "\n" + "two of the " + " ".join(rnd.choice("pqr") for _ in range(4))) for i in range(150)]
    rows += [(300 + i, f"entry {i} of {rnd.choice('ab')} {rnd.choice('abcd')} at {i}:{i} {rnd.choice('xyz')}") for i in range(40)]
    long = " ".join(f"word{chr(97 + k)}" for k in range(24))
    rows += [(500 + i, f"A long line of a template that differs in one name {rnd.choice('abcdefg')}x and then goes on {long}") for i in range(9)]
    rows += [(520 + i, f"Another long line of text that {rnd.choice('abcd')} stands {i % 2} in few documents {long}") for i in range(4)]
    rows += [(None, rows[3][1]), (None, None), (7, rows[7][1]), (7, rows[8][1]), (400, ""), (401, "x " * 5000)]
    df = spark.createDataFrame(rows, "doc_id long, text string").withColumns({c: F.lit(1) for c in ("n_dropped", "h", "_row", "_gone")})
    want = dropped(rows, {})
    assert want[0] == rows[0][1] and all(want[i] == "" for i in range(1, 60)) and 1 < sum(x != r[1] for x, r in zip(want[60:210], rows[60:210]))
    for params in ({}, {"max_leaf": 2}, {"max_leaf": 30}, {"max_broadcast": 0}):
        out = line_templates.drop_templates(df, params=params)
        assert out.columns == ["doc_id", "text", "h", "_row", "_gone", "n_dropped"]
        assert sorted(((r.doc_id, r.text) for r in out.collect()), key=str) == sorted(((i, w) for (i, _), w in zip(rows, want)), key=str)
    docs = [(r.doc_id, r.text) for r in common.table(spark, sf, "documents").collect()]
    got = line_templates.op7_line_templates(spark, sf).collect()
    assert sorted((r.doc_id, r.text) for r in got) == sorted((i, w) for (i, _), w in zip(docs, dropped(docs, {})))


def test_long_and_unspaced_lines(spark):
    long = "A passage that was copied once on " + " ".join(f"word{chr(97 + k)}" for k in range(20)) + " page {}."
    table = " ".join(["{}"] * 30)
    thai = "สวัสดีครับยินดีต้อนรับ"
    rows = [(1, long.format(1)), (2, long.format(2)), (3, "short line of text"), (4, "short line of text")]
    rows += [(10 + i, f"And ornd.\n{thai}\nok\n--------\n価格は{i}円です、本日限り\n" + table.format(*range(1000 * i, 1000 * i + 30))) for i in range(4)]
    rows += [(20 + i, f"And ornd.\n{thai}\nok\n--------") for i in range(3)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    for params in ({}, {"max_broadcast": 0}):
        got = {r.doc_id: r.text for r in line_templates.drop_templates(df, params=params).collect()}
        assert got[1] == rows[0][1] and got[2] == "" and got[3] == got[4] == "short line of text"
        assert got[10] == rows[4][1] and all(got[10 + i] == "\n".join(rows[4 + i][1].split("\n")[2:]) for i in range(1, 4))
        assert all(got[20 + i] == "ok\n--------" for i in range(3))


def test_bpe_is_the_library(spark):
    from tokenizers import Tokenizer

    path = bpe.default_vocabulary()
    ref = Tokenizer.from_file(path)
    spec = open(path, encoding="utf-8").read()
    own = bpe.Tokenizer(spec, 5_000, 5_000)
    packed = bpe.Tokenizer(spec, 5_000, 5_000, "packed")
    rnd = random.Random(3)
    parts = ["a", "b", "the", " ", "  ", "\n", "\t", "é", "ü", "😀", "1", "23", "'s", "'ll", "Ж", "中", "<|endoftext|>", "<|", "\u200b", "\u00a0", "ing", "ation", "AAAA", "\r\n", "\x00", "e\u0301", "----"]
    texts = ["".join(rnd.choice(parts) for _ in range(rnd.randint(0, 60))) for _ in range(600)] + ["a" * 3000, "=-" * 2000, "the" * 999] + ["".join(rnd.choice("abcdefghijklmnopqrstuvwxyz") for _ in range(rnd.randint(0, 200))) for _ in range(600)]
    for t, (n, ids, text) in zip(texts, own.digests(texts)):
        want = ref.encode(t, add_special_tokens=False).ids
        assert (n, ids) == (len(want), hashlib.sha256(",".join(map(str, want)).encode()).hexdigest())
        assert text == hashlib.sha256(ref.decode(want, skip_special_tokens=False).encode()).hexdigest()
    assert all(packed.encode(t) == ref.encode(t, add_special_tokens=False).ids for t in texts[:200])
    assert own.decode(own.encode(texts[5])) == ref.decode(ref.encode(texts[5]).ids, skip_special_tokens=False)
    rows = [(1, "one <|endoftext|> two"), (2, None), (None, ""), (None, "")]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = bpe.round_trip(df, path).collect()
    assert [r.n_tokens for r in got] == [len(ref.encode(t or "").ids) for _, t in rows]
    assert [r.tokens for r in bpe.encode(df, path).collect()] == [ref.encode(t or "").ids for _, t in rows]


def test_verification_is_exact():
    own = bpe.Tokenizer(open(bpe.default_vocabulary(), encoding="utf-8").read(), 10**6, 10**6)
    rnd = random.Random(1)
    ids = [i for i in own.bytes_of if i < 50_000]
    a, b = (np.array([rnd.choice(ids) for _ in range(3000)]) for _ in range(2))
    for x, y, good in zip(a.tolist(), b.tolist(), own.verify(a, b).tolist()):
        assert good == (own.exact(own.bytes_of[x] + own.bytes_of[y]) == [x, y])


def family(seed, n=220):
    rnd = random.Random(seed)
    base = [" ".join(rnd.choice("abcdefghijklmnop") * rnd.randint(1, 3) for _ in range(120)) for _ in range(4)]
    rows = []
    for i in range(n):
        w = rnd.choice(base).split()
        for _ in range(rnd.choice([0, 0, 1, 1, 2, 3, 5, 8])):
            w[rnd.randrange(len(w))] = f"zz{rnd.randrange(1000)}"
        if rnd.random() < 0.2:
            w = w[: rnd.randint(0, 110)]
        rows.append((i, " ".join(w).upper() if rnd.random() < 0.1 else " ".join(w)))
    return rows + [(500, None), (501, " \n "), (502, "one"), (503, "One"), (504, "a b c"), (505, "a b c "), (506, "É x"), (507, "é x")]


def test_near_duplicates(spark):
    rows = family(5)
    df = spark.createDataFrame(rows, "doc_id long, text string").withColumn("id", F.lit("clash"))
    for params in ({}, {"max_broadcast": 0}):
        got = {r.doc_id: (r.n_shingles, r.component_id, r.kept) for r in minhash.near_duplicates(df, params=params).collect()}
        assert got == {i: (n, c, i == c) for i, (n, c) in near_duplicates(rows).items()}
    assert minhash.near_duplicates(df.limit(0)).count() == 0
    # rows that repeat an id are one document
    a, b, c, d = ("".join(f"{x}{k} " for k in range(60)) for x in "abcd")
    several = spark.createDataFrame([(1, a), (1, b), (2, a + "end"), (3, b + "end"), (4, c), (5, c), (5, d), (6, d + "end"), (7, a + c), (1, a)], "doc_id long, text string")
    got = sorted((r.doc_id, r.component_id, r.kept) for r in minhash.near_duplicates(several).collect())
    assert got == [(1, 1, True)] * 3 + [(2, 1, False), (3, 1, False), (4, 4, True), (5, 4, False), (5, 4, False), (6, 4, False), (7, 7, True)]
    twice = spark.createDataFrame([(None, "a b"), (1, "a b"), (1, "a b"), (2, "c")], "doc_id long, text string")
    assert sorted((r.doc_id or 0, r.component_id, r.kept) for r in minhash.near_duplicates(twice).collect()) == [(0, 1, True), (1, 1, True), (1, 1, True), (2, 2, True)]


def test_classes_are_confirmed(spark):
    p = minhash.PARAMS
    five = "one two three four five"
    rows = [(1, five), (2, five.upper() + " "), (3, "a b c d e a b c d e a b"), (4, "b c d e a b c d e a b c"), (5, "other words"), (6, "other  words"), (None, "other words"), (7, "not the same")]
    docs = minhash.own(spark.createDataFrame(rows, "doc_id long, text string"), "doc_id", "text")
    base = common.cut(minhash.sketches(docs, "id", "text", p))
    for wrong in (False, True):  # as if two sets had one sum
        own = base.withColumns({"fp1": F.lit(1).cast("long"), "fp2": F.lit(1).cast("long"), "n": F.lit(1).cast("long")}).where("id >= 5 or id is null") if wrong else base
        classes = own.groupBy("fp1", "fp2", "n").agg(F.min("id").alias("rep_id"), F.min_by("th", "id").alias("rep_th"), F.count("*").alias("members"))
        classes = common.cut(classes.withColumn("key", F.monotonically_increasing_id()))
        assert classes.where("members > 1").count() == (1 if wrong else 3)
        assert (minhash.differing(docs, own, classes, p).count() == 1) == wrong


def test_bayes_plan():
    plan = minhash.least_matches(0.85, 168, 24, 1e-6)
    assert plan[-1][0] == 168 and all(a[1] < b[1] for a, b in zip(plan, plan[1:]))
    rnd = np.random.default_rng(0)
    n = 4000
    same = rnd.random((n, 168)) < 0.85
    a = rnd.integers(0, 60_000, (n, 168)).astype(np.uint16)
    assert minhash.survives(a, np.where(same, a, a + 1), plan).mean() > 0.999
    low = rnd.random((n, 168)) < 0.5
    assert minhash.survives(a, np.where(low, a, a + 1), plan).mean() < 0.01


def test_word_hashes():
    texts = ["Ab  c\td", "", " ", "ab c d", "é\x00x y"]
    sets = wordhash.shingle_sets(texts, 2, "gaps")
    assert (sets[0] == sets[3]).all() and [len(s) for s in sets] == [2, 0, 0, 2, 1]
    one = wordhash.shingle_sets(["a b"], 5, "gaps")[0]
    assert len(one) == 1 and one[0] != wordhash.shingle_sets(["ab"], 5, "gaps")[0][0]
    assert [p for _, p in wordhash.text_pieces(["abc", "de", "fghij", None], 5)] == [["abc", "de"], ["fghij", ""]]
