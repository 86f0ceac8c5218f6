"""Near-duplicate documents: MinHash bands, sequential Bayesian pruning, exact verification, components.

Texts are sets of distinct word shingles. Equal sets form a class by a 128-bit sum of their hashes, confirmed
by comparing every member's words with those of the one text that stands for the class; should two sets ever
share the sum, all starts anew with other hashes. Texts that agree on a band meet in its bucket. A bucket does not emit all its
pairs: its most connected member is compared with each other member, and what links is joined into components.
Then members outside the main component of a bucket meet a few of its best connected members, `rounds`
times. What remains are pairs of different components in one bucket. A document whose shingles are too rare
among the documents of other components cannot link with them (the overlap is bounded from above), which
settles the many loose members of a large group; the pairs left are compared.

A comparison reads signature batches: after each, the posterior of the similarity given the matches so far
(uniform prior) must leave at least `miss` for the threshold, or the pair is dropped. Survivors are verified
on the full sets. With the defaults a pair at the threshold has a chance of about 2e-6 to share no band.

Defined results: null and empty texts, and texts of gaps alone, have an empty set and link with nothing;
equal rows are in one class; rows with a null id take the component of an equal set, if any, and are kept; rows that
repeat an id are one document, and what links with any of its texts links with it; other columns are ignored.
"""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common, wordhash

PARAMS = {"width": 5, "percent": 85, "rows": 6, "bands": 28, "batch": 24, "miss": 1e-6, "rounds": 1, "pivots": 4, "max_broadcast": 1_000_000, "seed": 0}


def multipliers(n: int) -> np.ndarray:
    return wordhash.mix(np.arange(1, n + 1, dtype=np.uint64) * np.uint64(0xD1B54A32D192ED03)) | np.uint64(1)


def signatures(sets: list[np.ndarray], n: int) -> np.ndarray:
    """Least image of each non-empty set under n hash functions; a row for each set."""
    sizes = np.array([len(s) for s in sets])
    out = np.zeros((len(sets), n), np.uint64)
    full = np.flatnonzero(sizes)
    if len(full):
        flat = np.concatenate([sets[i] for i in full])
        starts = np.concatenate(([0], np.cumsum(sizes[full])[:-1]))
        for k, m in enumerate(multipliers(n)):
            out[full, k] = np.minimum.reduceat(flat * m, starts)
    return wordhash.mix(out)


def least_matches(threshold: float, n: int, batch: int, miss: float) -> list[tuple[int, int]]:
    """(hashes read, fewest matches to go on) after each batch."""
    out = []
    for seen in range(batch, n + 1, batch):

        def chance(m: int, seen: int = seen) -> float:  # P(similarity >= threshold | m of seen), a Beta tail as a binomial sum
            return sum(math.comb(seen + 1, j) * threshold**j * (1 - threshold) ** (seen + 1 - j) for j in range(m + 1))

        out.append((seen, next((m for m in range(seen + 1) if chance(m) >= miss), seen)))
    return out


def survives(a: np.ndarray, b: np.ndarray, plan: list[tuple[int, int]]) -> np.ndarray:
    """Which pairs of signatures pass every batch; later batches read only the pairs still in."""
    live, got, done = np.arange(len(a)), np.zeros(len(a), np.int64), 0
    for seen, least in plan:
        got = got + (a[live, done:seen] == b[live, done:seen]).sum(axis=1)
        on = got >= least
        live, got, done = live[on], got[on], seen
    out = np.zeros(len(a), bool)
    out[live] = True
    return out


def own(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """(id, th, text): a row is told by its id and a hash of its text."""
    return docs.select(F.col(id_col).cast("long").alias("id"), F.xxhash64(text_col).alias("th"), F.col(text_col).alias("text"))


def sketches(docs: DataFrame, id_col: str, text_col: str, p: dict) -> DataFrame:
    """id, th (hash of the text), n, fp1, fp2, sig (16 bits of each hash), bands, for every row; n is 0 for empty sets."""
    common.ship_package(common.session_of(docs))
    width, r, b = p["width"], p["rows"], p["bands"]
    other = [wordhash.mix(np.array([2 * p["seed"] + k], np.uint64) * np.uint64(0x5851F42D4C957F2D))[0] for k in (0, 1)]

    def rows(batches):
        import pyarrow as pa

        weights = wordhash.powers(np.uint64(0xC2B2AE3D27D4EB4F), r)
        for batch in batches:
            for at, part in wordhash.text_pieces(batch.column(2), 500_000):
                sets = wordhash.shingle_sets(part, width, "gaps")
                sig = signatures(sets, r * b)
                n = np.array([len(s) for s in sets], np.int64)
                fp = [np.array([int(np.add.reduce(f(s))) if len(s) else 0 for s in sets], np.uint64).view(np.int64) for f in [lambda s, k=k: wordhash.mix(s ^ k) for k in other]]
                bands = wordhash.mix((sig.reshape(len(sets), b, r) * weights).sum(axis=2, dtype=np.uint64) + np.arange(b, dtype=np.uint64)).view(np.int64)
                short = (sig >> np.uint64(48)).astype("<u2")
                flat = pa.ListArray.from_arrays(pa.array(np.arange(0, (len(sets) + 1) * b, b), pa.int32()), pa.array(bands.ravel()))
                yield pa.RecordBatch.from_arrays([*(batch.column(k).slice(at, len(part)) for k in (0, 1)), pa.array(n), pa.array(fp[0]), pa.array(fp[1]), pa.array([x.tobytes() for x in short], pa.binary()), flat], names=["id", "th", "n", "fp1", "fp2", "sig", "bands"])
        wordhash.release()

    return own(docs, id_col, text_col).mapInArrow(rows, "id long, th long, n long, fp1 long, fp2 long, sig binary, bands array<long>")


def bayes(pairs: DataFrame, reps: DataFrame, p: dict) -> DataFrame:
    """Pairs (a, b) that pass the size bound and the sequential test."""
    plan = least_matches(p["percent"] / 100, p["rows"] * p["bands"], p["batch"], p["miss"])
    side = reps.select("id", "n", "sig")
    both = pairs.join(side.select(F.col("id").alias("b"), F.col("n").alias("nb"), F.col("sig").alias("sb")), "b").join(side.select(F.col("id").alias("a"), F.col("n").alias("na"), F.col("sig").alias("sa")), "a")
    both = both.where(100 * F.least("na", "nb") >= p["percent"] * F.greatest("na", "nb")).select("a", "b", "sa", "sb")

    def rows(batches):
        import pyarrow as pa

        for x in batches:
            if not x.num_rows:
                continue
            sides = [np.frombuffer(b"".join(x.column(c).to_pylist()), "<u2").reshape(x.num_rows, -1) for c in (2, 3)]
            yield pa.RecordBatch.from_arrays([x.column(0), x.column(1)], names=["a", "b"]).filter(pa.array(survives(*sides, plan)))

    return both.mapInArrow(rows, "a long, b long")


def texts_of(docs: DataFrame, ids: DataFrame, reps: DataFrame, p: dict) -> DataFrame:
    """(id, text) of the wanted class ids: by broadcast while their number is small, else by a shuffle. docs as from `own`."""
    named = reps.select(F.col("id").alias("class"), F.col("doc").alias("id"), "th")
    wanted = common.lean(named.join(ids.select(F.col("id").alias("class")).distinct(), "class", "left_semi"), p["max_broadcast"], "minhash-ids")
    got = docs.join(wanted, ["id", "th"])
    return common.cut(got.groupBy(F.col("class").alias("id")).agg(F.min("text").alias("text")), "minhash-texts")


def differing(docs: DataFrame, base: DataFrame, classes: DataFrame, p: dict) -> DataFrame:
    """Classes in which some member's shingles are not those of the class's text. docs as from `own`.

    Texts with the same words in the same order are told to be equal by Spark; the others are compared as sets of shingles.
    A class may hold a large share of all rows: its text is copied to as many salts as it has ten thousands of members.
    """
    common.ship_package(common.session_of(docs))
    width = p["width"]
    many = classes.where("members > 1").select("key", "fp1", "fp2", "n", "rep_id", "rep_th", F.ceil(F.col("members") / 10_000).cast("int").alias("salts"))
    many = common.lean(many, p["max_broadcast"], "minhash-copied")
    rows = common.cut(base.select("id", "th", "fp1", "fp2", "n").join(many, ["fp1", "fp2", "n"]).select("id", "th", "key", "salts", (F.col("id").eqNullSafe(F.col("rep_id")) & (F.col("th") == F.col("rep_th"))).alias("is_rep")).distinct(), "minhash-members")
    word = lambda c: F.trim(F.regexp_replace(F.translate(c, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"), common.GAP, " "))
    few = rows.count() <= p["max_broadcast"]
    told = rows.withColumnRenamed("id", "row_id")
    found = docs.join(F.broadcast(told) if few else told, F.col("id").eqNullSafe(F.col("row_id")) & (docs["th"] == told["th"])).select("key", "salts", "is_rep", "text")
    found = common.cut(found.withColumn("salt", F.pmod(F.xxhash64("text"), F.col("salts"))), "minhash-copies")
    heads = found.where("is_rep").groupBy("key", "salts").agg(F.min("text").alias("head")).select("key", F.explode(F.sequence(F.lit(0).cast("long"), F.col("salts").cast("long") - 1)).alias("salt"), "head")
    both = found.where("not is_rep").join(heads, ["key", "salt"]).where(F.col("text") != F.col("head")).select("key", word(F.col("text")).alias("text"), word(F.col("head")).alias("head")).where(F.col("text") != F.col("head"))

    def other(batches):
        import pyarrow as pa

        def shingles(text: str) -> set:
            words = text.split(" ")
            return {tuple(words[i : i + width]) for i in range(max(1, len(words) - width + 1))}

        for x in batches:
            bad = [key for i in range(x.num_rows) for key, text, head in [[c[i].as_py() for c in x.columns]] if shingles(text) != shingles(head)]
            yield pa.RecordBatch.from_arrays([pa.array(bad, pa.int64())], names=["key"])
        wordhash.release()

    return both.mapInArrow(other, "key long").distinct()


def verify(pairs: DataFrame, texts: DataFrame, p: dict) -> DataFrame:
    """Pairs whose full sets are similar enough."""
    width, percent = p["width"], p["percent"]
    both = pairs.join(texts.select(F.col("id").alias("b"), F.col("text").alias("tb")), "b").join(texts.select(F.col("id").alias("a"), F.col("text").alias("ta")), "a").select("a", "b", "ta", "tb")

    def rows(batches):
        import pyarrow as pa

        for x in batches:
            keep, memo = np.zeros(x.num_rows, bool), {}
            each = (row for k in range(0, x.num_rows, 64) for row in zip(*(c.slice(k, 64).to_pylist() for c in x.columns), strict=True))
            for i, (a, b, ta, tb) in enumerate(each):
                for key, t in ((a, ta), (b, tb)):
                    if key not in memo:
                        if len(memo) > 64:
                            memo.clear()
                        memo[key] = wordhash.shingle_sets([t], width, "gaps")[0]
                sa, sb = memo.get(a), memo.get(b)
                sa = wordhash.shingle_sets([ta], width, "gaps")[0] if sa is None else sa
                both_n = len(np.intersect1d(sa, sb, assume_unique=True))
                keep[i] = 100 * both_n >= percent * (len(sa) + len(sb) - both_n) > 0
            yield pa.RecordBatch.from_arrays([x.column(0), x.column(1)], names=["a", "b"]).filter(pa.array(keep))
        wordhash.release()

    return both.mapInArrow(rows, "a long, b long")


def components(links: DataFrame) -> DataFrame:
    """(id, label): the least id reachable, for every end of a link. Labels spread along links and then jump to labels of labels."""
    both = common.cut(links.select("a", "b").unionByName(links.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct(), "cc-links")
    label = common.cut(both.groupBy(F.col("a").alias("id")).agg(F.least(F.col("a"), F.min("b")).alias("label")), "cc-0")
    while True:
        near = both.join(label.select(F.col("id").alias("b"), "label"), "b").groupBy(F.col("a").alias("id")).agg(F.min("label").alias("near"))
        new = label.join(near, "id").select("id", F.col("label").alias("old"), F.least("label", "near").alias("label"))
        up = label.select(F.col("id").alias("label"), F.col("label").alias("top"))
        new = common.cut(new.join(up, "label").select("id", "old", F.least("label", "top").alias("label")), "cc-n")
        label = new.select("id", "label")
        if new.where("old <> label").isEmpty():
            return label


def star_pairs(buckets: DataFrame) -> DataFrame:
    """(key, id) to (a, b): each member with the bucket's best connected one."""
    sizes = buckets.groupBy("key").agg(F.count("*").alias("size"))
    scored = buckets.join(sizes, "key").groupBy("id").agg(F.sum("size").alias("score"))
    ranked = buckets.join(scored, "id")
    best = ranked.groupBy("key").agg(F.max(F.struct("score", (-F.col("id")).alias("neg"))).alias("top")).select("key", (-F.col("top.neg")).alias("centre"))
    return buckets.join(best, "key").where("id <> centre").select(F.least("id", "centre").alias("a"), F.greatest("id", "centre").alias("b")).distinct()


def relabelled(buckets: DataFrame, label: DataFrame) -> DataFrame:
    return buckets.join(label, "id", "left").withColumn("label", F.coalesce("label", "id"))


def mixed(rows: DataFrame) -> DataFrame:
    """Rows of the buckets in which different components meet."""
    keys = rows.groupBy("key").agg(F.min("label").alias("lo"), F.max("label").alias("hi")).where("lo <> hi").select("key")
    return rows.join(keys, "key")


def with_main(rows: DataFrame) -> DataFrame:
    """Rows with the component that has most members in their bucket."""
    main = rows.groupBy("key", "label").agg(F.count("*").alias("k")).groupBy("key").agg(F.max(F.struct("k", "label")).alias("top")).select("key", F.col("top.label").alias("main"))
    return rows.join(main, "key")


def delegates(buckets: DataFrame, label: DataFrame, each: int) -> DataFrame:
    """(main, part, delegate): `each` of the best connected members of every component, one for each part of its ids."""
    sizes = buckets.groupBy("key").agg(F.count("*").alias("size"))
    score = buckets.join(sizes, "key").groupBy("id").agg(F.sum("size").alias("score"))
    best = relabelled(score, label).groupBy("label", F.pmod(F.xxhash64("id"), F.lit(each)).cast("int").alias("part")).agg(F.max(F.struct("score", (-F.col("id")).alias("neg"))).alias("top"))
    return best.select(F.col("label").alias("main"), "part", (-F.col("top.neg")).alias("delegate"))


def delegate_pairs(buckets: DataFrame, label: DataFrame, done: DataFrame, each: int = 3) -> DataFrame:
    """Members outside their bucket's main component, with delegates of that component."""
    outside = with_main(mixed(relabelled(buckets, label))).where("label <> main").select("id", "main").distinct()
    pairs = outside.join(delegates(buckets, label, each), "main").select(F.least("id", "delegate").alias("a"), F.greatest("id", "delegate").alias("b")).distinct()
    return pairs.join(done, ["a", "b"], "left_anti")


def residual_pairs(buckets: DataFrame, reps: DataFrame, label: DataFrame, docs: DataFrame, done: DataFrame, p: dict) -> DataFrame:
    """Pairs of different components in one bucket that could still link.

    Shingles found in one component alone are in no such pair. Of the others, a pair shares at most as many
    inside a pivot (a delegate of the bucket's main component) as the one with fewer of the pivot's has, and
    outside it as the one with fewer there has. That bound, for each of several pivots, leaves out most of a large
    group of loose copies, as what is too far from a pivot is too far from what is like the pivot. A pair that
    meets in several buckets is told in the first of them alone.
    """
    width, percent, pivots_each = p["width"], p["percent"], p["pivots"]
    first = common.cut(with_main(mixed(relabelled(buckets, label))), "minhash-mixed")
    members = first.select("id", "label").distinct()
    pivots = common.cut(delegates(buckets, label, pivots_each).join(first.select("main").distinct(), "main"), "minhash-pivots")
    texts = texts_of(docs, members.select("id").unionByName(pivots.select(F.col("delegate").alias("id"))), reps, p)

    def shingles(batches):
        import pyarrow as pa

        for x in batches:
            for at, part in wordhash.text_pieces(x.column(1), 500_000):
                sets = wordhash.shingle_sets(part, width, "gaps")
                ids = pa.array(np.repeat(x.column(0).to_numpy()[at : at + len(part)], [len(s) for s in sets]))
                yield pa.RecordBatch.from_arrays([ids, pa.array(np.concatenate(sets).view(np.int64))], names=["id", "s"])
        wordhash.release()

    flat = common.cut(texts.select("id", "text").mapInArrow(shingles, "id long, s long"), "minhash-shingles")
    theirs = flat.join(members, "id")
    shared = theirs.groupBy("s").agg(F.min("label").alias("lo"), F.max("label").alias("hi")).where("lo <> hi").select("s")
    theirs = common.cut(theirs.join(shared, "s").select("id", "s"), "minhash-shared")
    could = theirs.groupBy("id").agg(F.count("*").alias("m")).join(reps.select("id", "n"), "id").where(100 * F.col("m") >= percent * F.col("n"))
    left = common.cut(mixed(first.join(could, "id")), "minhash-left")
    # which of the pivots hold a shingle, as bits
    inside = flat.withColumnRenamed("id", "delegate").join(pivots, "delegate").groupBy("main", "s").agg(F.bit_or(F.expr("shiftleft(1, part)")).alias("held"))
    bits = [F.sum(F.coalesce(F.shiftright("held", k).bitwiseAND(F.lit(1)), F.lit(0))).alias(f"in{k}") for k in range(pivots_each)]
    parts = theirs.join(left.select("id", "main").distinct(), "id").join(inside, ["main", "s"], "left").groupBy("id", "main").agg(*bits)
    keys = left.groupBy("id").agg(F.array_sort(F.collect_list("key")).alias("keys"))  # as many as there are bands, at most
    left = common.cut(left.join(parts, ["id", "main"]).join(keys, "id"), "minhash-bounded")
    x, y = left.where("label <> main").alias("x"), left.alias("y")
    fits = (F.col("x.key") == F.col("y.key")) & (F.col("x.label") != F.col("y.label")) & ((F.col("y.label") == F.col("y.main")) | (F.col("x.id") < F.col("y.id")))
    for k in range(pivots_each):
        most = F.least(f"x.in{k}", f"y.in{k}") + F.least(F.col("x.m") - F.col(f"x.in{k}"), F.col("y.m") - F.col(f"y.in{k}"))
        fits = fits & (100 * most >= percent * (F.col("x.n") + F.col("y.n") - most))
    fits = fits & (F.array_min(F.array_intersect("x.keys", "y.keys")) == F.col("x.key"))
    pairs = x.join(y, fits).select(F.least("x.id", "y.id").alias("a"), F.greatest("x.id", "y.id").alias("b")).distinct()
    return pairs.join(done, ["a", "b"], "left_anti")


def linked(docs: DataFrame, reps: DataFrame, buckets: DataFrame, given: DataFrame | None, p: dict) -> DataFrame:
    """Component labels (id, label) of the classes that link with another, or are `given` as linked."""

    def confirmed(pairs: DataFrame) -> DataFrame:
        kept = common.cut(bayes(pairs, reps, p), "minhash-kept")
        texts = texts_of(docs, kept.select(F.col("a").alias("id")).unionByName(kept.select(F.col("b").alias("id"))), reps, p)
        return common.cut(verify(kept, texts, p), "minhash-links")

    done = common.cut(star_pairs(buckets), "minhash-star")
    links = confirmed(done) if given is None else given.unionByName(confirmed(done))
    label = components(links)
    for step in range(p["rounds"] + 1):
        more = delegate_pairs(buckets, label, done) if step < p["rounds"] else residual_pairs(buckets, reps, label, docs, done, p)
        more = common.cut(more, "minhash-more")
        new, done = confirmed(more), done.unionByName(more)
        if not new.isEmpty():
            links = links.unionByName(new)
            label = components(links)
    return label


def repeated(base: DataFrame, classes: DataFrame) -> DataFrame | None:
    """Links (a, b) between the classes of documents that have several texts; None, the usual case, without such documents."""
    many = base.where("n > 0 and id is not null").groupBy("id").agg(F.min("fp1").alias("x"), F.max("fp1").alias("y"), F.min("fp2").alias("u"), F.max("fp2").alias("v")).where("x <> y or u <> v").select("id")
    many = common.cut(many, "minhash-repeated")
    if many.isEmpty():
        return None
    of = common.cut(base.where("n > 0").select("id", "fp1", "fp2", "n").join(many, "id").join(classes.select("fp1", "fp2", "n", "key"), ["fp1", "fp2", "n"]).select("id", "key").distinct(), "minhash-of")
    return common.cut(of.join(of.groupBy("id").agg(F.min("key").alias("a")), "id").where("a < key").select("a", F.col("key").alias("b")).distinct(), "minhash-given")


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", params: dict | None = None) -> DataFrame:
    """id, n_shingles, component_id, kept of every row of docs."""
    p = PARAMS | (params or {})
    spark, mark, texts = common.session_of(docs), common.made(), own(docs, id_col, text_col)
    base = common.cut(sketches(docs, id_col, text_col, p), "minhash-base", wide=False)
    classes = base.where("n > 0").groupBy("fp1", "fp2", "n").agg(F.min("id").alias("rep_id"), F.min_by("th", "id").alias("rep_th"), F.count("*").alias("members")).where("rep_id is not null")
    # the number of a class is fixed when the table is written
    classes = common.cut(classes.withColumn("key", F.monotonically_increasing_id()), "minhash-classes")
    if not differing(texts, base, classes, p).isEmpty():
        common.drop_since(spark, mark)
        return near_duplicates(docs, id_col, text_col, p | {"seed": p["seed"] + 1})
    given = repeated(base, classes)
    named = classes.select("key", F.col("rep_id").alias("id"), F.col("rep_th").alias("th"), "fp1", "fp2", "n")
    reps = common.cut(base.join(named, ["id", "th", "fp1", "fp2", "n"]).select(F.col("key").alias("id"), F.col("id").alias("doc"), "th", "n", "sig", "bands"), "minhash-reps")
    if reps.count() > classes.count():  # rows that are equal
        reps = common.cut(reps.dropDuplicates(["id"]), "minhash-reps")
    rows_ = reps.select("id", F.explode("bands").alias("key"))
    shared = rows_.groupBy("key").agg(F.count("*").alias("size")).where("size > 1").select("key")
    buckets = common.cut(rows_.join(shared, "key", "left_semi"), "minhash-buckets")
    label = linked(texts, reps, buckets, given, p)
    least = label.join(classes.select(F.col("key").alias("id"), F.col("rep_id").alias("doc")), "id")
    tops = least.groupBy("label").agg(F.min("doc").alias("component"))
    of = least.join(tops, "label").select(F.col("id").alias("key"), "component")
    known = classes.join(of, "key", "left").select("fp1", "fp2", "n", F.coalesce("component", "rep_id").alias("component"))
    out = base.select("id", "n", "fp1", "fp2").join(known, ["fp1", "fp2", "n"], "left")
    component = F.coalesce("component", "id")
    out = out.select(F.col("id").alias(id_col), F.col("n").alias("n_shingles"), component.alias("component_id"), F.coalesce(component == F.col("id"), F.lit(True)).alias("kept"))
    out = common.cut(out, "minhash-out")
    common.drop_since(spark, mark, out)
    return out


def op9_near_duplicates(spark, sf_dir: str) -> DataFrame:
    return near_duplicates(common.table(spark, sf_dir, "documents").select("doc_id", "text"))


ORACLE = r"""
WITH RECURSIVE w AS (
  SELECT doc_id, list_filter(string_split_regex(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS ws FROM documents),
g AS (
  SELECT doc_id, list_distinct(CASE WHEN len(ws) = 0 THEN [] WHEN len(ws) < 5 THEN [array_to_string(ws, ' ')]
    ELSE list_transform(range(1, len(ws) - 3), lambda i: array_to_string(ws[i:i + 4], ' ')) END) AS gs FROM w),
n AS (SELECT doc_id, len(gs) AS n FROM g),
s AS (SELECT doc_id, unnest(gs) AS x FROM g),
c AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS k FROM s a JOIN s b ON a.x = b.x AND a.doc_id < b.doc_id GROUP BY 1, 2),
l AS (SELECT a, b FROM c JOIN n na ON na.doc_id = a JOIN n nb ON nb.doc_id = b WHERE 100 * k >= 85 * (na.n + nb.n - k)),
e AS (SELECT a, b FROM l UNION ALL SELECT b, a FROM l),
r AS (SELECT a, b FROM e UNION SELECT r.a, e.b FROM r JOIN e ON r.b = e.a),
t AS (SELECT a, min(b) AS top FROM r GROUP BY a)
SELECT doc_id, n AS n_shingles, least(doc_id, coalesce(top, doc_id)) AS component_id, doc_id = least(doc_id, coalesce(top, doc_id)) AS kept
FROM n LEFT JOIN t ON a = doc_id
"""
