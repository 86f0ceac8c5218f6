"""Language identification of mixed text: scripts narrow, word scores weigh, Viterbi labels spans.

A word (run of letters) gets a score in each language from its letter trigrams. Languages never seen in
the word's script are out. Viterbi with a penalty for every switch then labels each word; the language with
most letters is the document's. Scores are whole numbers (1/64 nat), so results do not depend on the order
of summing. All work is in numpy over the code points of a batch: linear in the text, however long.

A document whose best language is not beaten anywhere by more than the penalty has that one label
throughout; this is tested on running sums. Only other documents are stepped word by word, side by side.

Fitting uses about `max_train` labelled documents, the same number of each language as far as it has them, chosen
by hash, whole; prediction covers every row. A word whose letters are of several scripts is in those languages
that use most of its letters.
Defined results: null texts and texts without a letter are `und` with score 0; a null id is not held out
and never trains; with no labelled document at all everything is `und`; ties go to the first language by name. Columns
of the input that bear the name of an output column are replaced by it; all others are kept, whatever their names.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import common, wordhash

BITS = 16
SCALE = 64
PARAMS = {"max_train": 20_000, "penalty_nats": 12.0, "min_share": 0.5, "min_gain": 2.5, "chars_per_step": 500_000}

#: First and last code points of scripts.
SCRIPTS = {
    "latin": [(0x41, 0x24F), (0x1E00, 0x1EFF), (0xFB00, 0xFB06)],
    "greek": [(0x370, 0x3FF), (0x1F00, 0x1FFF)],
    "cyrillic": [(0x400, 0x52F)],
    "hebrew": [(0x590, 0x5FF)],
    "arabic": [(0x600, 0x6FF), (0x750, 0x77F), (0xFB50, 0xFDFF), (0xFE70, 0xFEFF)],
    "devanagari": [(0x900, 0x97F)],
    "thai": [(0xE00, 0xE7F)],
    "hangul": [(0x1100, 0x11FF), (0xAC00, 0xD7AF)],
    "kana": [(0x3040, 0x30FF)],
    "han": [(0x3400, 0x4DBF), (0x4E00, 0x9FFF), (0xF900, 0xFAFF), (0x20000, 0x2FA1F)],
}
NAMES = ("other", *SCRIPTS)

_tables: dict[str, np.ndarray] = {}


def tables() -> tuple[np.ndarray, np.ndarray]:
    """(lower-case letter or 0, script number) for every code point; made once in each process."""
    if not _tables:
        low = np.zeros(0x110000, np.uint32)
        for c in range(0x110000):
            ch = chr(c)
            if ch.isalpha():
                one = ch.lower()
                low[c] = ord(one) if len(one) == 1 else c
        script = np.zeros(0x110000, np.uint8)
        for k, spans in enumerate(SCRIPTS.values(), 1):
            for a, b in spans:
                script[a : b + 1] = k
        _tables.update(low=low, script=script)
    return _tables["low"], _tables["script"]


def code_points(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """Code points of all texts, each followed by a 0, and where each text ends."""
    joined = "\0".join(texts) + "\0"
    cp = np.frombuffer(joined.encode("utf-32-le", "surrogatepass"), np.uint32)
    ends = np.cumsum(np.fromiter((len(t) + 1 for t in texts), np.int64, len(texts)))
    return cp, ends


def trigrams(cp: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(bucket at each letter, letter positions, letters as lower case with 0 between words)."""
    low = tables()[0][cp]
    before = np.concatenate(([np.uint32(0)], low[:-1]))
    after = np.concatenate((low[1:], [np.uint32(0)]))
    at = np.flatnonzero(low)
    h = before[at].astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    h = (h ^ (h >> np.uint64(29))) + low[at].astype(np.uint64)
    h = h * np.uint64(0xBF58476D1CE4E5B9)
    h = (h ^ (h >> np.uint64(32))) + after[at].astype(np.uint64)
    h = h * np.uint64(0x94D049BB133111EB)
    return (h >> np.uint64(64 - BITS)).astype(np.int64), at, low


class Model:
    """langs, table (bucket x language, whole numbers), allowed (script x language)."""

    def __init__(self, langs: list[str], counts: np.ndarray, scripts: np.ndarray):
        self.langs = langs
        p = (counts + 0.5) / (counts.sum(axis=0, keepdims=True) + 0.5 * (1 << BITS)) if len(langs) else counts
        self.table = np.round(np.log(p) * SCALE).astype(np.int32) if len(langs) else np.zeros((1 << BITS, 0), np.int32)
        self.allowed = scripts > 0

    def word_scores(self, cp: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(document of each word, its letters, its score in each language)."""
        bucket, at, low = trigrams(cp)
        first = np.flatnonzero(np.concatenate(([True], np.diff(at) > 1))) if len(at) else np.zeros(0, np.int64)
        doc = np.searchsorted(ends, at[first], side="right")
        letters = np.diff(np.append(first, len(at)))
        score = np.stack([np.add.reduceat(self.table[:, k].take(bucket), first) if len(first) else np.zeros(0, np.int32) for k in range(len(self.langs))], axis=1).astype(np.int64)
        scripts = tables()[1][low[at]]
        out = ~self.allowed[scripts[first]]
        if len(first):
            of_several = np.flatnonzero(np.minimum.reduceat(scripts, first) != np.maximum.reduceat(scripts, first))
            for w in of_several:
                out[w] = 2 * self.allowed[scripts[first[w] : first[w] + letters[w]]].sum(axis=0) < letters[w]
        lost = out.all(axis=1)  # a script that no language uses says nothing
        score[lost] = 0
        floor = -40 * SCALE
        narrowed = out & ~lost[:, None]
        score = np.where(narrowed, np.where(narrowed, np.int64(0), score).min(axis=1, initial=0)[:, None] + floor, score)
        return doc, letters, score

    def label(self, texts: list[str], penalty: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(document, letters, language number) of every word of the texts."""
        return self.labelled(texts, penalty)[:3]

    def labelled(self, texts: list[str], penalty: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """As `label`, and the score of every word in all languages; all are 0 if no language uses its script."""
        cp, ends = code_points(texts)
        doc, letters, score = self.word_scores(cp, ends)
        n, k = score.shape
        if not n:
            return doc, letters, np.zeros(0, np.int64), score
        starts = np.flatnonzero(np.concatenate(([True], np.diff(doc) > 0)))
        sizes = np.diff(np.append(starts, n))
        best = np.add.reduceat(score, starts, axis=0).argmax(axis=1)
        own = np.repeat(best, sizes)
        lead = score - score[np.arange(n), own][:, None]
        # the largest gain of any stretch in any other language, in each document
        run = np.cumsum(lead, axis=0)
        base = np.zeros_like(run[starts])
        base[1:] = run[starts[1:] - 1]
        run -= np.repeat(base, sizes, axis=0)
        big = np.int64(4) * (np.abs(run).max() + 1)
        step = np.repeat(np.arange(len(starts)), sizes)[:, None] * big
        before = np.concatenate((np.zeros((1, k), np.int64), run[:-1]))
        before[starts] = 0
        lowest = np.minimum.accumulate(before - step, axis=0) + step
        gain = np.maximum.reduceat(run - lowest, starts, axis=0).max(axis=1)
        label = own.copy()
        hard = np.flatnonzero(gain > penalty)
        if len(hard):
            self._viterbi(score, starts[hard], sizes[hard], penalty, label)
        return doc, letters, label, score

    def _viterbi(self, score: np.ndarray, starts: np.ndarray, sizes: np.ndarray, penalty: int, label: np.ndarray) -> None:
        """Best paths of several documents at once, longest first, one word of each at a time."""
        order = np.argsort(-sizes, kind="stable")
        starts, sizes = starts[order], sizes[order]
        k = score.shape[1]
        value = score[starts].copy()
        live = np.searchsorted(-sizes, -np.arange(1, sizes[0] + 1), side="right")  # documents with so many words
        back: list[np.ndarray] = []
        every = np.arange(k)
        for t in range(1, sizes[0]):
            m = live[t]
            now = value[:m]
            top = now.argmax(axis=1)
            peak = now[np.arange(m), top][:, None] - penalty
            stay = now >= peak
            back.append(np.where(stay, every, top[:, None]).astype(np.uint8))
            value[:m] = np.where(stay, now, peak) + score[starts[:m] + t]
        state = value.argmax(axis=1)
        for t in range(sizes[0] - 1, -1, -1):
            m = live[t]
            label[starts[:m] + t] = state[:m]
            if t:
                state[:m] = back[t - 1][np.arange(m), state[:m]]

    def predict(self, texts, penalty: int, most: int) -> tuple[list[str], np.ndarray]:
        """(language, share of letters) of each text of an Arrow column."""
        lang, share = ["und"] * len(texts), np.zeros(len(texts))
        if not self.langs:
            return lang, share
        k = len(self.langs)
        for a, part in wordhash.text_pieces(texts, most):
            doc, letters, label = self.label(part, penalty)
            weight = np.bincount(doc * k + label, weights=letters, minlength=len(part) * k).reshape(len(part), k)
            total = weight.sum(axis=1)
            for i in np.flatnonzero(total):
                j = int(weight[i].argmax())
                lang[a + i], share[a + i] = self.langs[j], weight[i, j] / total[i]
        return lang, share

    def fits(self, texts, penalty: int, most: int, min_share: float, min_gain: float) -> np.ndarray:
        """Which texts of an Arrow column are in one language: it has `min_share` of all letters, those of scripts
        that no language uses included, and its words score `min_gain` nats a letter more than under equal chances."""
        out, k = np.zeros(len(texts), bool), len(self.langs)
        for a, part in wordhash.text_pieces(texts, most):
            doc, letters, label, score = self.labelled(part, penalty)
            known = score.any(axis=1)
            total = np.bincount(doc, weights=letters, minlength=len(part))
            at = doc[known] * k + label[known]
            weight = np.bincount(at, weights=letters[known], minlength=len(part) * k).reshape(len(part), k)
            own = score[known, label[known]] / SCALE + letters[known] * (BITS * np.log(2))
            gain = np.bincount(at, weights=own, minlength=len(part) * k).reshape(len(part), k)
            best, row = weight.argmax(axis=1), np.arange(len(part))
            held = weight[row, best]
            out[a : a + len(part)] = (held > 0) & (held >= min_share * total) & (gain[row, best] >= min_gain * held)
        return out


def spans(model: Model, text: str, penalty: int) -> list[tuple[int, int, str]]:
    """(first, end, language) of each stretch of words with one label."""
    cp, _ = code_points([text])
    at = np.flatnonzero(tables()[0][cp])
    _, letters, label = model.label([text], penalty)
    ends = np.cumsum(letters)
    out: list[tuple[int, int, str]] = []
    for i, k in enumerate(label):
        a, b = int(at[ends[i] - letters[i]]), int(at[ends[i] - 1]) + 1
        if out and out[-1][2] == model.langs[k]:
            out[-1] = (out[-1][0], b, out[-1][2])
        else:
            out.append((a, b, model.langs[k]))
    return out


def held_out(id_col: str):
    return F.coalesce(F.crc32(F.col(id_col).cast("string").cast("binary")) % 5 == 0, F.lit(False))


def chosen(key: Column, share: Column) -> Column:
    """About that share of rows, by a hash of 63 bits: shares far below one in a billion still choose."""
    return F.shiftrightunsigned(F.xxhash64(key, F.lit("train")), 1) < F.least(share * F.lit(2.0**63), F.lit(float(2**63 - 1024))).cast("long")


def shares(counts: dict[str, int], max_train: int) -> dict[str, float]:
    """The share of each language's documents to train on: an equal number of each, what rare ones lack going to the others."""
    out, left, room = {}, sorted(counts.items(), key=lambda x: (x[1], x[0])), max_train
    for k, (lang, n) in enumerate(left):
        own = min(n, room / (len(left) - k))
        out[lang] = own / n
        room -= own
    return out


def fit(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", max_train: int = PARAMS["max_train"], counts: dict[str, int] | None = None) -> Model:
    """Letter trigram counts of about max_train training documents, chosen by hash and taken whole.

    counts: documents of each language, where they are known; else they are counted, one row a language.
    """
    common.ship_package(common.session_of(docs))
    train = docs.where(F.col(id_col).isNotNull() & ~held_out(id_col) & F.col(lang_col).isNotNull())
    if counts is None:
        counts = {r[0]: r[1] for r in train.groupBy(lang_col).count().collect()}
    taken = shares(counts, max_train)
    if any(x < 1 for x in taken.values()):
        share = F.element_at(F.create_map(*[F.lit(x) for pair in taken.items() for x in pair]), F.col(lang_col))
        train = train.where(chosen(F.col(id_col), F.coalesce(share, F.lit(0.0))) | (share >= 1))

    def count(batches):
        import pyarrow as pa

        for b in batches:
            for at, part in wordhash.text_pieces(b.column(1), 500_000):
                langs = np.array(b.column(0).slice(at, len(part)).to_pylist())
                for lang in sorted(set(langs.tolist())):
                    bucket, places, low = trigrams(code_points([t for t, own in zip(part, langs == lang) if own])[0])
                    got = np.bincount(bucket, minlength=1 << BITS)
                    by_script = np.bincount(tables()[1][low[places]], minlength=len(NAMES))
                    used, scripts = np.flatnonzero(got), np.flatnonzero(by_script)
                    n = np.concatenate((got[used], by_script[scripts]))
                    yield pa.RecordBatch.from_arrays([pa.array([lang] * len(n), pa.string()), pa.array(np.concatenate((used, -1 - scripts))), pa.array(n)], names=["lang", "bucket", "n"])
        wordhash.release()

    parts = train.select(F.col(lang_col).alias("lang"), F.col(text_col).alias("text")).where(F.col("text").isNotNull()).mapInArrow(count, "lang string, bucket long, n long")
    rows = parts.groupBy("lang", "bucket").agg(F.sum("n").alias("n")).toPandas()  # at most 2^16 rows a language
    langs = sorted(set(rows["lang"]))
    counts, scripts = np.zeros((1 << BITS, len(langs))), np.zeros((len(NAMES), len(langs)))
    for k, lang in enumerate(langs):
        own = rows[rows["lang"] == lang]
        is_script = own["bucket"].to_numpy() < 0
        counts[own["bucket"].to_numpy()[~is_script], k] = own["n"].to_numpy()[~is_script]
        scripts[-1 - own["bucket"].to_numpy()[is_script], k] = own["n"].to_numpy()[is_script]
    return Model(langs, counts, scripts >= np.maximum(1, 0.01 * scripts.sum(axis=0, keepdims=True)))


def _mapped(docs: DataFrame, model: Model, text_col: str, p: dict, schema, finish) -> DataFrame:
    spark = common.session_of(docs)
    common.ship_package(spark)
    sent = spark.sparkContext.broadcast(model)
    penalty, most, k = int(p["penalty_nats"] * SCALE), p["chars_per_step"], docs.columns.index(text_col)

    def rows(batches):
        for b in batches:
            yield finish(b, *sent.value.predict(b.column(k), penalty, most))
        wordhash.release()

    return docs.mapInArrow(rows, schema)


def predict(docs: DataFrame, model: Model, text_col: str = "text", params: dict | None = None, names: tuple[str, str] = ("lang_pred", "score")) -> DataFrame:
    """docs with two more columns: language, and the share of the letters labelled so. Columns that bear their names are replaced."""
    docs = common.without(docs, *names)
    from pyspark.sql.types import DoubleType, StringType, StructField, StructType

    def finish(b, lang, share):
        import pyarrow as pa

        return pa.RecordBatch.from_arrays([*b.columns, pa.array(lang, pa.string()), pa.array(share, pa.float64())], names=[*b.schema.names, *names])

    schema = StructType([*docs.schema.fields, StructField(names[0], StringType()), StructField(names[1], DoubleType())])
    return _mapped(docs, model, text_col, PARAMS | (params or {}), schema, finish)


def identified(docs: DataFrame, model: Model, text_col: str = "text", params: dict | None = None) -> DataFrame:
    """Rows of docs in one language that the model knows: by share of the letters and by fit of its words."""
    p = PARAMS | (params or {})
    spark = common.session_of(docs)
    common.ship_package(spark)
    sent = spark.sparkContext.broadcast(model)
    penalty, k = int(p["penalty_nats"] * SCALE), docs.columns.index(text_col)

    def rows(batches):
        import pyarrow as pa

        for b in batches:
            yield b.filter(pa.array(sent.value.fits(b.column(k), penalty, p["chars_per_step"], p["min_share"], p["min_gain"])))
        wordhash.release()

    return docs.mapInArrow(rows, docs.schema)


def op4_language(spark, sf_dir: str) -> DataFrame:
    docs = common.table(spark, sf_dir, "documents")
    model = fit(docs)
    out = predict(docs.select("doc_id", "text"), model)
    return out.select("doc_id", held_out("doc_id").alias("held_out"), "lang_pred", "score")
