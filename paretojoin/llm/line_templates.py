"""Line dedup by a log-template tree.

A line goes down a tree of fixed depth: number of tokens, then its leading tokens, with variable fields
(tokens with digits, addresses) as wildcards. In a leaf, lines that agree in enough positions share a
template; the others start their own. A template found in `min_docs` documents or more is boilerplate:
its lines are dropped from all documents but the one with the smallest id, so its content stays once.
A long line (`long_chars` characters or more) recurs from `long_docs` documents on, if its masked text is the
same and few of its tokens are variable; agreement with a template alone does not count there.
A line under `min_tokens` tokens (also one of a script without spaces) is compared as it stands, unmasked.

Leaves met in fewer documents cannot hold such a template and never leave the first pass, where they are
hashes. The rest are grouped as distinct masked lines with counts. A line belongs to the first leader it agrees
with, and leads if there is none; more frequent lines come first. A leaf with more than `max_leaf` lines takes
rounds: its first `max_leaf` open lines give leaders, all other open lines are held against them in shards, and
what agrees with none stays open. So `max_leaf` sets what one task holds and never the result.

Defined results: null texts stay null; lines under `min_tokens` tokens are dropped only if they have `min_chars`
characters and a letter; a line repeated in
one document counts once; rows with a null id keep no template as first; equal rows count as documents of
their own and get equal texts; lines of a leaf that are equally frequent lead in the order of their text. All
columns of the input are kept, but one named n_dropped, whose place the count takes.
"""

from __future__ import annotations

import re

import numpy as np
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import common, wordhash

WILD = "<*>"
#: What makes a token variable, but for "://".
SIGN = re.compile("[0-9@]")
PARAMS = {"depth": 3, "min_tokens": 3, "min_chars": 8, "min_docs": 5, "long_chars": 100, "long_docs": 2, "similarity": 0.7, "max_leaf": 1_000, "max_broadcast": 1_000_000}
#: Turns a line's hash into that of the leaf that it is on its own.
OWN = 0x2545F4914F6CDD1D


def masked(line: str, tokens: list[str]) -> list[str]:
    sign = SIGN.search
    if sign(line) or "://" in line:
        return [WILD if sign(t) or "://" in t else t for t in tokens]
    return tokens


def number(text: str) -> int:
    return xxhash.xxh64_intdigest(text) - (1 << 63)


def leaf_of(tokens: list[str], depth: int) -> int:
    return number(f"{len(tokens)}\0" + "\0".join(tokens[:depth]))


def shapes(text: str | None, p: dict):
    """(line number, compared line, its tokens or None, least documents as a line of its own or None) of each line that counts.

    A line with tokens goes down the tree; a long or unmasked line is also a leaf of its own, in which nothing but itself can lead.
    """
    if not text:
        return
    long_chars, min_tokens, most = p["long_chars"], p["min_tokens"], 1 - p["similarity"]
    for i, line in enumerate(text.split("\n")):
        tokens = line.split()
        if len(tokens) >= min_tokens:
            chars = sum(map(len, tokens)) + len(tokens) - 1
            tokens = masked(line, tokens)
            long = chars >= long_chars and tokens.count(WILD) <= most * len(tokens)
            yield i, " ".join(tokens), tokens, p["long_docs"] if long else None
        elif tokens:
            whole = " ".join(tokens)
            if len(whole) >= p["min_chars"] and any(map(str.isalpha, whole)):
                yield i, whole, None, p["long_docs"] if len(whole) >= long_chars else p["min_docs"]


def lines_of(text: str | None, p: dict):
    """(leaf, line hash, compared line, line number, least documents) for each leaf of each line that counts."""
    for i, whole, tokens, least in shapes(text, p):
        h = number(whole)
        if tokens is not None:
            yield leaf_of(tokens, p["depth"]), h, whole, i, p["min_docs"]
        if least is not None:
            yield h ^ OWN, h, whole, i, least


def leaves_of(text: str | None, p: dict) -> set[tuple[int, int]]:
    """(leaf, least documents) of a text's lines, each leaf once."""
    out = set()
    for _, whole, tokens, least in shapes(text, p):
        if tokens is not None:
            out.add((leaf_of(tokens, p["depth"]), p["min_docs"]))
        if least is not None:
            out.add((number(whole) ^ OWN, least))
    return out


def templates(lines: list[str], similarity: float) -> list[int]:
    """For each line of a leaf the number of the line that leads its template; earlier lines lead."""
    split = [x.split(" ") for x in lines]
    width = max(map(len, split), default=0)
    if any(len(s) != width for s in split):  # two leaves with one hash: each line for itself
        return list(range(len(lines)))
    ids: dict[str, int] = {}
    m = np.array([[ids.setdefault(t, len(ids)) for t in s] for s in split])
    wild = ids.get(WILD, -1)
    lead, left = np.full(len(lines), -1), np.arange(len(lines))
    while len(left):
        k = left[0]
        same = (m[left] == m[k]) | (m[left] == wild) | (m[k] == wild)
        near = same.mean(axis=1) >= similarity
        lead[left[near]] = k
        left = left[~near]
    return lead.tolist()


def first_near(lines: list[str], leaders: list[str], similarity: float) -> list[int]:
    """For each line the number of the first leader it agrees with, or -1."""
    heads = [x.split(" ") for x in leaders]
    ids: dict[str, int] = {WILD: 0}
    m = {}
    for w in {len(s) for s in heads}:
        own = [k for k, s in enumerate(heads) if len(s) == w]
        m[w] = own, np.array([[ids.setdefault(t, len(ids)) for t in heads[k]] for k in own])
    out = []
    for line in lines:
        s = line.split(" ")
        own, table = m.get(len(s), ((), None))
        if not len(own):
            out.append(-1)
            continue
        x = np.array([ids.get(t, -1) for t in s])
        near = np.flatnonzero(((table == x) | (table == 0) | (x == 0)).mean(axis=1) >= similarity)
        out.append(own[near[0]] if len(near) else -1)
    return out


def in_rounds(lines: DataFrame, lead, p: dict) -> DataFrame:
    """(leaf, h, template) of leaves (leaf, h, n, line, lines) too large for one task, as `lead` would give on a whole leaf."""
    most, similarity = p["max_leaf"], p["similarity"]

    def assign(left, right):
        import pandas as pd

        right = right.sort_values(["n", "line"], ascending=[False, True], kind="stable").reset_index(drop=True)
        got = first_near(left["line"].tolist(), right["line"].tolist(), similarity)
        template = [None if k < 0 else int(right["h"].iat[k]) for k in got]
        return left[["leaf", "h", "n", "line", "lines"]].assign(template=pd.array(template, "Int64"))

    done, rest = None, common.cut(lines.select("leaf", "h", "n", "line", "lines"), "lines-open")
    while True:
        order = Window.partitionBy("leaf").orderBy(F.desc("n"), "line", "h")
        block = common.cut(rest.withColumn("place", F.row_number().over(order)).where(F.col("place") <= most).drop("place"), "lines-block")
        led = common.cut(block.groupBy("leaf").applyInPandas(lead, "leaf long, h long, template long"), "lines-led")
        done = led if done is None else done.unionByName(led)
        shards = F.ceil(F.col("lines") / most)
        others = rest.join(block.select("leaf", "h"), ["leaf", "h"], "left_anti").withColumn("shard", F.pmod(F.xxhash64("h"), shards))
        leaders = block.join(led.where("h = template").select("leaf", "h"), ["leaf", "h"], "left_semi").withColumn("shard", F.explode(F.sequence(F.lit(0).cast("long"), shards - 1)))
        held = others.groupBy("leaf", "shard").cogroup(leaders.groupBy("leaf", "shard")).applyInPandas(assign, "leaf long, h long, n long, line string, lines long, template long")
        held = common.cut(held, "lines-held")
        done = done.unionByName(held.where("template is not null").select("leaf", "h", "template"))
        rest = held.where("template is null").drop("template")
        sizes = rest.groupBy("leaf").agg(F.count("*").alias("lines"))
        rest = rest.drop("lines").join(sizes, "leaf")
        if rest.isEmpty():
            return done


def small_set(df: DataFrame, most: int) -> tuple[np.ndarray, ...] | None:
    """The columns of a narrow table of whole numbers, ordered by the first, if its rows are few enough to send everywhere."""
    if df.count() > most:
        return None
    found = df.toArrow()
    cols = [c.to_numpy() for c in found.columns]
    order = np.argsort(cols[0], kind="stable")
    return tuple(c[order] for c in cols)


def places_in(known: np.ndarray, wanted: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(which wanted numbers are among the sorted known ones, where)."""
    if not len(known):
        return np.zeros(len(wanted), bool), np.zeros(len(wanted), np.int64)
    at = np.minimum(np.searchsorted(known, wanted), len(known) - 1)
    return known[at] == wanted, at


def recurring(docs: DataFrame, id_col: str, text_col: str, p: dict) -> DataFrame:
    """(h, first): hash of each masked line of a recurring template, and the document that keeps it."""
    spark = common.session_of(docs)
    common.ship_package(spark)
    own = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text"))

    def leaves(batches):
        import pyarrow as pa

        for b in batches:
            for _, part in wordhash.text_pieces(b.column(1)):
                found = [x for t in part for x in leaves_of(t, p)]
                yield pa.RecordBatch.from_arrays([pa.array([x[0] for x in found], pa.int64()), pa.array([x[1] for x in found], pa.int64())], names=["leaf", "least"])
        wordhash.release()

    busy = own.mapInArrow(leaves, "leaf long, least long").groupBy("leaf").agg(F.count("*").alias("n"), F.min("least").alias("least")).where("n >= least").select("leaf", "least")
    busy = common.cut(busy, "lines-leaves")
    few = small_set(busy.select("leaf"), p["max_broadcast"])
    sent = spark.sparkContext.broadcast(None if few is None else few[0])

    def candidates(batches):
        import pyarrow as pa

        pieces = ((b.column(0).slice(at, len(part)).to_pylist(), part) for b in batches for at, part in wordhash.text_pieces(b.column(1), 500_000))
        for ids, part in pieces:
            rows = [(i, *x) for i, t in zip(ids, part, strict=True) for x in {(leaf, h, line) for leaf, h, line, *_ in lines_of(t, p)}]
            if not rows:
                continue
            own_ids, leaf, h, line = zip(*rows)
            out = pa.RecordBatch.from_arrays([pa.array(own_ids, pa.int64()), pa.array(leaf, pa.int64()), pa.array(h, pa.int64()), pa.array(line, pa.string())], names=["id", "leaf", "h", "line"])
            yield out if sent.value is None else out.filter(pa.array(places_in(sent.value, np.array(leaf, np.int64))[0]))
        wordhash.release()

    found = own.mapInArrow(candidates, "id long, leaf long, h long, line string")
    if few is None:
        found = found.join(busy.select("leaf"), "leaf", "left_semi")
    found = common.cut(found, "lines-found", wide=False)
    distinct = common.cut(found.groupBy("leaf", "h").agg(F.count("*").alias("n"), F.min("line").alias("line")), "lines-distinct")
    sizes = common.cut(distinct.groupBy("leaf").agg(F.count("*").alias("lines")), "lines-sizes")
    large = (F.col("lines") > p["max_leaf"]) & (F.col("lines") > 1)

    def lead(pdf):
        import pandas as pd

        pdf = pdf.sort_values(["n", "line"], ascending=[False, True], kind="stable").reset_index(drop=True)
        led = templates(pdf["line"].tolist(), p["similarity"])
        return pd.DataFrame({"leaf": pdf["leaf"], "h": pdf["h"], "template": pdf["h"].to_numpy()[led]})

    some = distinct.join(sizes.where(~large & (F.col("lines") > 1)), "leaf").groupBy("leaf").applyInPandas(lead, "leaf long, h long, template long")
    # most leaves hold one line, which leads
    alone = distinct.join(sizes.where("lines = 1").select("leaf"), "leaf", "left_semi").select("leaf", "h", F.col("h").alias("template"))
    of = common.cut(some.unionByName(alone), "lines-templates")
    if not sizes.where(large).isEmpty():
        of = of.unionByName(in_rounds(distinct.join(sizes.where(large), "leaf"), lead, p))
    # many lines of a leaf have one document in common: count documents, not lines
    per_doc = found.select("id", "leaf", "h").join(of, ["leaf", "h"]).select("leaf", "template", "id").groupBy("leaf", "template", "id").agg(F.max(F.lit(1)).alias("one"), F.count("*").alias("rows"))
    # rows without an id are documents of their own
    counts = per_doc.groupBy("leaf", "template").agg(F.sum(F.when(F.col("id").isNull(), F.col("rows")).otherwise(F.lit(1))).alias("docs"), F.min("id").alias("first")).join(busy, "leaf").where("docs >= least").select("leaf", "template", "first")
    # one template may have a large share of all lines: a few counts go to them, not they to one task
    return common.cut(of.join(common.lean(counts, p["max_broadcast"], "lines-counts"), ["leaf", "template"]).groupBy("h").agg(F.min("first").alias("first")), "lines-recurring")


def drop_templates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", params: dict | None = None) -> DataFrame:
    """Every row of docs, its text without recurring lines, and n_dropped."""
    p = PARAMS | (params or {})
    spark = common.session_of(docs)
    docs = common.without(docs, "n_dropped")
    mark = common.made()
    known = recurring(docs, id_col, text_col, p)
    common.drop_since(spark, mark, known)
    few = small_set(known.select("h", F.coalesce("first", F.lit(0)).alias("first"), F.col("first").isNull().cast("long").alias("nobody")), p["max_broadcast"])
    from pyspark.sql.types import LongType, StructField, StructType

    schema = StructType([*docs.schema.fields, StructField("n_dropped", LongType())])
    if few is not None:
        sent = spark.sparkContext.broadcast(few)
        t, k = docs.columns.index(text_col), docs.columns.index(id_col)

        def rows(batches):
            import pyarrow as pa

            h_of, first, nobody = sent.value
            for b in batches:
                for at, part in wordhash.text_pieces(b.column(t), 500_000):
                    ids = b.column(k).slice(at, len(part)).to_pylist()
                    found = [(row, n, number(whole)) for row, text in enumerate(part) for n, whole, _, _ in shapes(text, p)]
                    gone: dict[int, set[int]] = {}
                    if found:
                        known_, place = places_in(h_of, np.array([x[2] for x in found], np.int64))
                        for j in np.flatnonzero(known_):
                            row, n, _ = found[j]
                            if ids[row] is None or nobody[place[j]] or first[place[j]] != ids[row]:
                                gone.setdefault(row, set()).add(n)
                    piece = b.slice(at, len(part))
                    if gone:
                        texts = piece.column(t).to_pylist()
                        for row, lines in gone.items():
                            texts[row] = "\n".join([x for n, x in enumerate(texts[row].split("\n")) if n not in lines])
                        own = pa.array(texts, pa.string())
                    else:
                        own = piece.column(t)
                    dropped = pa.array([len(gone.get(row, ())) for row in range(len(part))], pa.int64())
                    yield pa.RecordBatch.from_arrays([*[own if j == t else c for j, c in enumerate(piece.columns)], dropped], names=[*piece.schema.names, "n_dropped"])
            wordhash.release()

        return docs.mapInArrow(rows, schema)

    def places(batches):
        import pyarrow as pa

        for b in batches:
            out = [(i, key, number(whole), n) for i, key, text in zip(*(c.to_pylist() for c in b.columns), strict=True) for n, whole, _, _ in shapes(text, p)]
            cols = list(zip(*out)) if out else [[]] * 4
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in cols], names=["id", "key", "h", "line_no"])

    key, gone, of = common.unused(docs, "_row", "_gone", "_of")
    keyed = docs.withColumn(key, common.row_key(id_col, text_col))
    placed = keyed.select(F.col(id_col).cast("long").alias("id"), F.col(key).alias("key"), F.col(text_col).alias("text")).mapInArrow(places, "id long, key long, h long, line_no long")
    lost = placed.join(known, "h").where(F.col("id").isNull() | ~F.col("id").eqNullSafe(F.col("first"))).groupBy(F.col("id").alias(of), F.col("key").alias(f"{of}key")).agg(F.collect_set("line_no").alias(gone))
    joined = keyed.join(lost, F.col(id_col).cast("long").eqNullSafe(F.col(of)) & (F.col(key) == F.col(f"{of}key")), "left")
    left = F.array_join(F.filter(F.split(text_col, "\n", -1), lambda x, i: ~F.array_contains(gone, i.cast("long"))), "\n")
    has = F.col(gone).isNotNull()
    return joined.select(*[F.when(has, left).otherwise(F.col(text_col)).alias(c) if c == text_col else F.col(f"`{c}`") for c in docs.columns], F.when(has, F.size(gone)).otherwise(0).cast("long").alias("n_dropped"))


def op7_line_templates(spark, sf_dir: str) -> DataFrame:
    return drop_templates(common.table(spark, sf_dir, "documents").select("doc_id", "text"))
