"""Benchmark decontamination: BM25 over an inverted index of test items, with block-max WAND.

Test items are the indexed documents (long ones in units of at most half a passage); every passage of the
corpus, a window of words that overlaps the next by half, is a query. A unit is wanted if its score reaches
a share of its score against itself; impacts are divided by that bound, so that 1 is the threshold for all.
A whole batch of passages first meets the upper bound: each unit has rare terms that hold most of its score,
and a passage without enough of these cannot reach it. Passages that may reach some unit are searched by
block-max WAND. What it finds is verified in the whole document: shingles of the question and of the answer.

The index is sent to the executors in blocks of at most `max_items` test items, each block against all rows.
Defined results: null and empty texts, and items without words, match nothing; a passage shorter than the
window is the whole text; equal rows give equal results; items of equal text are reported each.
"""

from __future__ import annotations

import bisect
import math
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common, wordhash

PARAMS = {"window": 128, "share": 0.6, "essential": 0.6, "k1": 1.2, "b": 0.75, "block": 32, "width": 5, "overlap": 0.8, "max_items": 20_000, "chars_per_step": 1_000_000}


@dataclass
class Part:
    """Question or answer of an item: its distinct shingles."""

    shingles: np.ndarray
    width: int


def question_answer(text: str) -> tuple[str, str]:
    """An answer follows the last question mark, or else the last line break before other text."""
    cut = text.rfind("?") + 1 or text.rstrip().rfind("\n") + 1
    q, a = text[:cut].strip(), text[cut:].strip()
    return (q, a) if q and a else (text, "")


def part_of(text: str, width: int) -> Part | None:
    hashes, _ = wordhash.words([text], "alnum")
    if not len(hashes):
        return None
    width = min(width, len(hashes))
    return Part(np.unique(wordhash.runs(hashes, width)), width)


class Index:
    """Inverted index of units with normalised impacts, in blocks that know their largest impact."""

    def __init__(self, items: list[tuple[int, str, str]], p: dict):
        self.p = p
        self.items = [i for i, _, _ in items]
        self.parts = [(part_of(q, p["width"]), part_of(a, p["width"])) for _, q, a in items]
        units: list[tuple[int, np.ndarray]] = []
        most = p["window"] // 2
        for k, (_, q, a) in enumerate(items):
            h, _ = wordhash.words([f"{q}\n{a}"], "alnum")
            pieces = math.ceil(len(h) / most)
            units += [(k, u) for u in np.array_split(h, pieces)] if pieces else []
        self.item_of = np.array([k for k, _ in units], np.int64)
        sizes = np.array([len(u) for _, u in units], np.float64)
        mean = sizes.mean() if len(units) else 1.0
        counted = [np.unique(u, return_counts=True) for _, u in units]
        flat = np.concatenate([t for t, _ in counted]) if units else np.zeros(0, np.uint64)
        tf = np.concatenate([c for _, c in counted]).astype(float) if units else np.zeros(0)
        unit = np.repeat(np.arange(len(units)), [len(t) for t, _ in counted]) if units else np.zeros(0, np.int64)
        self.terms, term = np.unique(flat, return_inverse=True)
        df = np.bincount(term, minlength=len(self.terms))
        idf = np.log1p((len(units) - df + 0.5) / (df + 0.5))
        score = idf[term] * tf * (p["k1"] + 1) / (tf + p["k1"] * (1 - p["b"] + p["b"] * sizes[unit] / mean))
        own = np.bincount(unit, weights=score, minlength=len(units))
        self.impact = score / (p["share"] * own[unit])  # 1 is the threshold of every unit
        order = np.lexsort((unit, term))
        self.unit, self.impact, term_sorted = unit[order], self.impact[order], term[order]
        self.start = np.searchsorted(term_sorted, np.arange(len(self.terms) + 1))
        self.top = np.maximum.reduceat(self.impact, self.start[:-1]) if len(flat) else np.zeros(0)
        # rare terms that hold the share `essential` of each unit's score, and what the others can add
        rank = np.lexsort((-self.impact, df[term_sorted], self.unit))
        own_impact = np.bincount(self.unit, weights=self.impact, minlength=len(units))
        run = np.cumsum(self.impact[rank])
        first = np.searchsorted(self.unit[rank], np.arange(len(units)))
        before = run - self.impact[rank] - np.repeat((run - self.impact[rank])[first], np.bincount(self.unit, minlength=len(units))) if len(flat) else run
        self.essential = np.zeros(len(flat), bool)
        self.essential[rank] = before < p["essential"] * own_impact[self.unit[rank]]
        held = np.bincount(self.unit, weights=self.impact * self.essential, minlength=len(units))
        self.need = 1 - (own_impact - held)
        es = np.flatnonzero(self.essential)
        self.e_unit, self.e_impact = self.unit[es], self.impact[es]
        self.e_start = np.searchsorted(term_sorted[es], np.arange(len(self.terms) + 1))
        self.filter = np.zeros(1 << 20, bool)
        self.filter[(self.terms >> np.uint64(44)).astype(np.int64)] = True
        size = p["block"]
        self.lists = []
        for t in range(len(self.terms)):
            u, x = self.unit[self.start[t] : self.start[t + 1]].tolist(), self.impact[self.start[t] : self.start[t + 1]].tolist()
            self.lists.append((u, x, [max(x[i : i + size]) for i in range(0, len(x), size)], [u[min(i + size, len(u)) - 1] for i in range(0, len(u), size)]))

    def term_ids(self, hashes: np.ndarray) -> np.ndarray:
        """Term of each word, -1 for words of no item."""
        out = np.full(len(hashes), -1, np.int64)
        if len(self.terms):
            at = np.flatnonzero(self.filter[(hashes >> np.uint64(44)).astype(np.int64)])
            k = np.minimum(np.searchsorted(self.terms, hashes[at]), len(self.terms) - 1)
            hit = self.terms[k] == hashes[at]
            out[at[hit]] = k[hit]
        return out

    def promising(self, term: np.ndarray, window: np.ndarray) -> np.ndarray:
        """Windows (of word occurrences given as term and window) that may reach some unit."""
        n_e = np.diff(self.e_start)
        some = n_e[term] > 0
        pair = np.unique(window[some] * np.int64(len(self.terms)) + term[some])
        window, term = pair // len(self.terms), pair % len(self.terms)
        n = n_e[term]
        if not n.sum():
            return np.zeros(0, np.int64)
        place = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n) + np.repeat(self.e_start[term], n)
        key = np.repeat(window, n) * np.int64(len(self.need)) + self.e_unit[place]
        keys, at = np.unique(key, return_inverse=True)
        got = np.bincount(at, weights=self.e_impact[place])
        return np.unique(keys[got >= self.need[keys % len(self.need)] - 1e-9] // len(self.need))

    def search(self, query: list[int]) -> list[tuple[int, float]]:
        """Block-max WAND: all units that score at least 1 for a set of terms."""
        out, size = [], self.p["block"]
        lists = [self.lists[t] for t in query]
        bound = [float(self.top[t]) for t in query]
        at = [0] * len(lists)
        live = list(range(len(lists)))
        limit = 1 - 1e-9
        while live:
            live.sort(key=lambda i: lists[i][0][at[i]])
            total, pivot = 0.0, -1
            for k, i in enumerate(live):
                total += bound[i]
                if total >= limit:
                    pivot = k
                    break
            if pivot < 0:
                break
            unit = lists[live[pivot]][0][at[live[pivot]]]
            while pivot + 1 < len(live) and lists[live[pivot + 1]][0][at[live[pivot + 1]]] == unit:
                pivot += 1
            # the blocks that would hold the pivot
            blocks = [bisect.bisect_left(lists[i][3], unit, at[i] // size) for i in live[: pivot + 1]]
            most = sum(lists[i][2][b] for i, b in zip(live, blocks) if b < len(lists[i][2]))
            if most < limit:
                ends = [lists[i][3][b] for i, b in zip(live, blocks) if b < len(lists[i][3])]
                if pivot + 1 < len(live):  # beyond the pivot's lists another one may add to the sum
                    ends.append(lists[live[pivot + 1]][0][at[live[pivot + 1]]] - 1)
                goal = min(ends, default=unit) + 1
                movers = live[: pivot + 1]
            elif lists[live[0]][0][at[live[0]]] == unit:
                score = sum(lists[i][1][at[i]] for i in live[: pivot + 1])
                if score >= limit:
                    out.append((unit, score))
                goal, movers = unit + 1, live[: pivot + 1]
            else:
                goal, movers = unit, [i for i in live[:pivot] if lists[i][0][at[i]] < unit]
            for i in movers:
                at[i] = bisect.bisect_left(lists[i][0], goal, at[i])
            live = [i for i in live if at[i] < len(lists[i][0])]
        return out

    def overlap(self, item: int, doc: np.ndarray, grams: dict[int, np.ndarray]) -> tuple[float, float]:
        """Shares of the question's and of the answer's shingles that the document holds; an absent part counts as held."""
        out = []
        for part in self.parts[item]:
            if part is None:
                out.append(1.0)
                continue
            if part.width not in grams:
                grams[part.width] = wordhash.runs(doc, part.width)
            out.append(float(np.isin(part.shingles, grams[part.width]).mean()))
        return out[0], out[1]

    def scan(self, texts: list[str]) -> list[tuple[int, int, int, float, float, float]]:
        """(text, item, first word of its best passage, score as a share of the threshold, overlaps), verified alone."""
        hashes, bound = wordhash.words(texts, "alnum")
        term = self.term_ids(hashes)
        at = np.flatnonzero(term >= 0)
        if not len(at):
            return []
        step = self.p["window"] // 2
        doc = np.searchsorted(bound, at, side="right") - 1
        n_windows = np.maximum(1, np.ceil(np.diff(bound) / step).astype(np.int64) - 1)
        first = np.concatenate(([0], np.cumsum(n_windows)))
        slot = (at - bound[doc]) // step
        last = n_windows[doc] - 1
        # a word is in the window that starts at its half and in the one before
        w1, w0 = np.minimum(slot, last), np.maximum(slot - 1, 0)
        window = np.concatenate((first[doc] + w1, (first[doc] + w0)[w0 < w1]))
        terms = np.concatenate((term[at], term[at][w0 < w1]))
        good = self.promising(terms, window)
        if not len(good):
            return []
        mask = np.zeros(first[-1], bool)
        mask[good] = True
        some = mask[window]
        pair = np.unique(window[some] * np.int64(len(self.terms)) + terms[some])
        cuts = np.searchsorted(pair // len(self.terms), good)
        best: dict[tuple[int, int], tuple[float, int]] = {}
        for k, w in enumerate(good):
            query = (pair[cuts[k] : cuts[k + 1] if k + 1 < len(good) else len(pair)] % len(self.terms)).tolist()
            d = int(np.searchsorted(first, w, side="right") - 1)
            for unit, score in self.search(query):
                key = (d, int(self.item_of[unit]))
                best[key] = max(best.get(key, (0.0, 0)), (score, int(w - first[d]) * step))
        out, grams, held = [], {}, -1
        for (d, item), (score, place) in sorted(best.items()):
            if d != held:
                grams, held = {}, d
            q, a = self.overlap(item, hashes[bound[d] : bound[d + 1]], grams)
            if q >= self.p["overlap"] and a >= self.p["overlap"]:
                out.append((d, item, place, score, q, a))
        return out


def item_blocks(benchmark: DataFrame, id_col: str, text_col: str, answer_col: str | None, p: dict):
    """Lists of (item, question, answer), at most about max_items each."""
    own = benchmark.where(F.col(id_col).isNotNull() & F.col(text_col).isNotNull()).select(F.col(id_col).alias("i"), F.col(text_col).alias("q"), (F.col(answer_col) if answer_col else F.lit(None).cast("string")).alias("a"))
    n = math.ceil(max(1, own.count()) / p["max_items"])
    for k in range(n):
        rows = own.where(F.pmod(F.xxhash64("i", "q"), F.lit(n)) == k).collect()
        yield [(r.i, *((r.q, r.a) if r.a else question_answer(r.q))) for r in sorted(rows, key=lambda r: (r.i, r.q))]


def contaminated(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text: str = "text", answer_col: str | None = None, params: dict | None = None) -> DataFrame:
    """id, item, first word of the passage, score, question and answer overlap of every verified pair."""
    p = PARAMS | (params or {})
    spark = common.session_of(docs)
    common.ship_package(spark)
    kinds = docs.schema[id_col].dataType.simpleString(), benchmark.schema[item_col].dataType.simpleString()
    schema = f"`{id_col}` {kinds[0]}, `{item_col}` {kinds[1]}, passage_word long, score double, question_overlap double, answer_overlap double"
    out = None
    for block in item_blocks(benchmark, item_col, item_text, answer_col, p):
        sent = spark.sparkContext.broadcast(Index(block, p))

        def rows(batches, sent=sent):
            import pyarrow as pa

            index = sent.value
            for b in batches:
                found = [(at + d, *rest) for at, part in wordhash.text_pieces(b.column(1), p["chars_per_step"]) for d, *rest in index.scan(part)]
                if found:
                    d, item, *rest = zip(*found)
                    yield pa.RecordBatch.from_arrays([b.column(0).take(pa.array(d)), pa.array([index.items[i] for i in item]), pa.array(rest[0], pa.int64()), *[pa.array(x, pa.float64()) for x in rest[1:]]], names=[id_col, item_col, "passage_word", "score", "question_overlap", "answer_overlap"])

        got = docs.select(id_col, text_col).mapInArrow(rows, schema)
        out = got if out is None else out.unionByName(got)
    return out


def clean(docs: DataFrame, benchmark: DataFrame, text_col: str = "text", item_col: str = "item_id", item_text: str = "text", answer_col: str | None = None, params: dict | None = None) -> DataFrame:
    """Rows of docs that hold no verified test item; one narrow pass for each block of items."""
    p = PARAMS | (params or {})
    spark = common.session_of(docs)
    common.ship_package(spark)
    k = docs.columns.index(text_col)
    for block in item_blocks(benchmark, item_col, item_text, answer_col, p):
        sent = spark.sparkContext.broadcast(Index(block, p))

        def rows(batches, sent=sent):
            import pyarrow as pa

            for b in batches:
                keep = np.ones(b.num_rows, bool)
                for at, part in wordhash.text_pieces(b.column(k), p["chars_per_step"]):
                    keep[[at + d for d, *_ in sent.value.scan(part)]] = False
                yield b.filter(pa.array(keep))

        docs = docs.mapInArrow(rows, docs.schema)
    return docs


def op6_decontaminate(spark, sf_dir: str) -> DataFrame:
    return contaminated(common.table(spark, sf_dir, "documents"), common.table(spark, sf_dir, "benchmark"))
