"""Byte-level BPE by speculation and verification, and decoding.

A word's tokens are first guessed by greedy longest match. A sequence is the merge result exactly if each
pair of neighbours, put together as bytes, merges back into that same pair; so all new neighbour pairs of a
batch are tested at once, in numpy, by undoing merges on both sides of the seam. Words with a failing pair,
and those alone, are merged exactly. Guesses, verdicts and words are kept for the life of a worker, within
bounds (a full store is emptied, which costs time and changes nothing).

Defined results: null and empty texts give no tokens; special tokens in a text are matched as the library
does; every other text round-trips, as its bytes are all in the vocabulary. Other columns are ignored.
"""

from __future__ import annotations

import hashlib
import heapq
import json
from array import array
from collections.abc import Iterator

import numpy as np
import regex
from pyspark.sql import DataFrame

from . import common, wordhash

#: Fixed value: the pre-tokenizer's pattern.
PATTERN = r"""'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"""
#: Words of a generation (two are kept) and neighbour pairs; both only cost time where they are too small.
PARAMS = {"max_words": 450_000, "max_pairs": 1_000_000}


def byte_signs() -> dict[str, int]:
    """Printable stand-ins of the 256 bytes, by rule: those that print stand for themselves, the others follow from 256."""
    plain = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    rest = [b for b in range(256) if b not in set(plain)]
    return {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(rest)}


def check(j: dict) -> None:
    """Raises ValueError for a tokenizer that does more than byte-level BPE with special tokens found as they stand."""
    model, before = j["model"], j.get("pre_tokenizer") or {}
    wrong = [name for name, bad in {
        "model": model.get("type", "BPE") != "BPE" or any(model.get(k) for k in ("dropout", "unk_token", "continuing_subword_prefix", "end_of_word_suffix", "byte_fallback", "ignore_merges")),
        "normalizer": j.get("normalizer") is not None,
        "pre_tokenizer": before.get("type") != "ByteLevel" or before.get("add_prefix_space", True) or not before.get("use_regex", True),
        "added_tokens": any(not t["content"] or any(t.get(k) for k in ("lstrip", "rstrip", "single_word")) for t in j.get("added_tokens", [])),
    }.items() if bad]
    if wrong:
        raise ValueError(f"this tokenizer's {', '.join(wrong)} are not handled")


class Tokenizer:
    """form: what is kept of a word. listed: its ids as text, and its decoded bytes; packed: its ids as 32-bit numbers."""

    def __init__(self, spec: str, max_words: int, max_pairs: int, form: str = "listed"):
        j = json.loads(spec)
        check(j)
        signs = byte_signs()
        self.bytes_of: dict[int, bytes] = {i: bytes(signs[c] for c in t) for t, i in j["model"]["vocab"].items()}
        self.id_of = {b: i for i, b in self.bytes_of.items()}
        merges = [m.split(" ") if isinstance(m, str) else m for m in j["model"]["merges"]]
        pairs = [(j["model"]["vocab"][a], j["model"]["vocab"][b], j["model"]["vocab"][a + b]) for a, b in merges]
        self.merge = {(a, b): (rank, c) for rank, (a, b, c) in reversed(list(enumerate(pairs)))}
        n = max(self.bytes_of) + 1
        # how each token came about: its parts and when; single bytes have no parts and come before all merges
        self.left, self.right, self.born = np.arange(n), np.arange(n), np.full(n, -1, np.int64)
        for rank, (a, b, c) in reversed(list(enumerate(pairs))):
            self.left[c], self.right[c], self.born[c] = a, b, rank
        keys = np.array([a * n + b for a, b in self.merge], np.int64)
        order = np.argsort(keys)
        self.keys, self.ranks, self.n = keys[order], np.array([r for r, _ in self.merge.values()], np.int64)[order], n
        # the longest token by its first bytes: nothing longer is tried there
        self.longest: dict[bytes, int] = {}
        for b in self.id_of:
            for k in (1, 2, 3):
                self.longest[b[:k]] = max(self.longest.get(b[:k], 0), len(b))
        self.specials = {t["content"]: t["id"] for t in j.get("added_tokens", [])}
        self.bytes_of |= {i: t.encode() for t, i in self.specials.items()}
        #: A text without any of these signs holds no special token.
        self.starts = sorted({t[0] for t in self.specials})
        self.special_split = regex.compile("(" + "|".join(regex.escape(t) for t in sorted(self.specials, key=len, reverse=True)) + ")") if self.specials else None
        self.words = regex.compile(PATTERN)
        self.max_words, self.max_pairs = max_words, max_pairs
        self.form = form
        self.text_of = [str(i) for i in range(max(self.bytes_of) + 1)]
        self.raw_of = [self.bytes_of.get(i, b"") for i in range(max(self.bytes_of) + 1)]
        #: Words of this generation and of the one before; what is used again moves on, the rest goes.
        self.known: dict[str, tuple[str, bytes] | bytes] = {}
        self.before: dict[str, tuple[str, bytes] | bytes] = {}
        self.fits: dict[int, bool] = {}

    def guess(self, word: bytes) -> list[int]:
        """Greedy longest match; every byte is a token, so it always ends."""
        out, at, end, get, longest = [], 0, len(word), self.id_of.get, self.longest.get
        while at < end:
            head = word[at : at + 3]
            stop = min(end, at + (longest(head) or longest(head[:2]) or 1))
            while (i := get(word[at:stop])) is None:
                stop -= 1
            out.append(i)
            at = stop
        return out

    def rank_of(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """Rank of the merge of a and b, or a number beyond all ranks."""
        key = a * self.n + b
        at = np.minimum(np.searchsorted(self.keys, key), len(self.keys) - 1)
        return np.where(self.keys[at] == key, self.ranks[at], np.int64(1 << 40))

    def verify(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """For each pair: does merging the bytes of both give just the two?

        Backwards in time: the later born of the two tokens at the seam is taken apart. While both stand,
        up to the time that one was born or absorbed, a merge across the seam must not have been due.
        """
        good = np.ones(len(a), bool)
        live = np.arange(len(a))
        left, right = a.astype(np.int64), b.astype(np.int64)
        until_l = np.full(len(a), np.int64(1 << 40))  # when each side was absorbed into its next form
        until_r = until_l.copy()
        while len(live):
            across = self.rank_of(left, right)
            # a merge takes place at its rank; of equal ranks the leftmost goes first
            clash = (across < until_l) & (across < until_r) | (across == until_r) & (across < until_l)
            good[live[clash]] = False
            born_l, born_r = self.born[left], self.born[right]
            go = ~clash & ((born_l >= 0) | (born_r >= 0))
            live, left, right, until_l, until_r, born_l, born_r = (x[go] for x in (live, left, right, until_l, until_r, born_l, born_r))
            take_left = born_l > born_r
            # equal times: the right token's own merge of the same rank comes after the left's
            take_right = ~take_left
            until_l, until_r = np.where(take_left, born_l, until_l), np.where(take_right, born_r, until_r)
            left, right = np.where(take_left, self.right[left], left), np.where(take_right, self.left[right], right)
        return good

    def exact(self, word: bytes) -> list[int]:
        """The merges themselves, lowest rank and then leftmost first; long words on a linked list with a heap."""
        id_of = self.id_of
        tok = [id_of[word[i : i + 1]] for i in range(len(word))]
        if len(tok) <= 40:
            merge, none = self.merge.get, (1 << 40, -1)
            due = [merge(p, none) for p in zip(tok, tok[1:])]
            while due and (best := min(due)) is not none:
                i = due.index(best)
                tok[i : i + 2] = (best[1],)
                del due[i]
                if i:
                    due[i - 1] = merge((tok[i - 1], tok[i]), none)
                if i < len(due):
                    due[i] = merge((tok[i], tok[i + 1]), none)
            return tok
        prev, nxt = list(range(-1, len(tok) - 1)), [*range(1, len(tok)), -1]
        heap = [(m[0], i, tok[i], tok[i + 1]) for i in range(len(tok) - 1) if (m := self.merge.get((tok[i], tok[i + 1])))]
        heapq.heapify(heap)
        while heap:
            _, i, a, b = heapq.heappop(heap)
            k = nxt[i] if tok[i] == a else -1
            if k < 0 or tok[k] != b:
                continue
            tok[i], tok[k] = self.merge[a, b][1], -1
            nxt[i] = nxt[k]
            if nxt[k] >= 0:
                prev[nxt[k]] = i
            for at in (prev[i], i):
                if at >= 0 and nxt[at] >= 0 and (m := self.merge.get((tok[at], tok[nxt[at]]))):
                    heapq.heappush(heap, (m[0], at, tok[at], tok[nxt[at]]))
        return [t for t in tok if t >= 0]

    def kept(self, ids: list[int]) -> tuple[str, bytes] | bytes:
        return array("i", ids).tobytes() if self.form == "packed" else (",".join([self.text_of[i] for i in ids]), b"".join([self.raw_of[i] for i in ids]))

    def learn(self, lists: list[list[str]]) -> None:
        """Tokens of the new words of all lists: guessed, tested pair by pair, merged only where a test fails."""
        every = set().union(*lists)
        if len(self.known) > self.max_words:
            self.before, self.known = self.known, {}
        known, before = self.known, self.before
        words = [w for w in every if w not in known]
        if before:
            known.update((w, before[w]) for w in words if w in before)
            words = [w for w in words if w not in known]
        words = [w for w in words if w not in self.specials]
        known.update((t, self.kept([i])) for t, i in self.specials.items())
        if len(self.fits) > self.max_pairs:
            self.fits.clear()
        n, fits = self.n, self.fits
        raw = [w.encode("utf-8", "surrogatepass") for w in words]
        guesses = [self.guess(w) for w in raw]
        pairs = [[a * n + b for a, b in zip(g, g[1:])] for g in guesses]
        fresh = np.array(list({p for ps in pairs for p in ps if p not in fits}), np.int64)
        if len(fresh):
            fits.update(zip(fresh.tolist(), self.verify(fresh // n, fresh % n).tolist()))
        for w, r, g, ps in zip(words, raw, guesses, pairs):
            if not all([fits[p] for p in ps]):
                g = self.exact(r)
            known[w] = self.kept(g)

    def split(self, text: str) -> list[str]:
        """Words and, apart from them, special tokens."""
        if not any([c in text for c in self.starts]):
            return self.words.findall(text)
        out: list[str] = []
        for k, part in enumerate(self.special_split.split(text)):
            out += [part] if k % 2 else self.words.findall(part)
        return out

    def digests(self, texts: list[str]) -> Iterator[tuple[int, str, str]]:
        """(tokens, SHA-256 of the ids, SHA-256 of the decoded text) of each text."""
        lists = [self.split(t) for t in texts]
        self.learn(lists)
        known = self.known.__getitem__
        for ws in lists:
            ids, parts = zip(*map(known, ws)) if ws else ((), ())
            listed, decoded = ",".join(ids).encode(), b"".join(parts)
            try:
                decoded.decode()
            except UnicodeDecodeError:
                decoded = decoded.decode("utf-8", "replace").encode()
            yield (listed.count(b",") + 1 if ids else 0), hashlib.sha256(listed).hexdigest(), hashlib.sha256(decoded).hexdigest()

    def packs(self, texts: list[str]) -> list[bytes]:
        """The ids of each text as 32-bit numbers."""
        lists = [self.split(t) for t in texts]
        self.learn(lists)
        return [b"".join(map(self.known.__getitem__, ws)) for ws in lists]

    def encode(self, text: str) -> list[int]:
        if self.form == "packed":
            return array("i", self.packs([text])[0]).tolist()
        words = self.split(text)
        self.learn([words])
        return [int(i) for w in words for i in self.known[w][0].split(",")]

    def decode(self, ids: list[int]) -> str:
        return b"".join([self.bytes_of[i] for i in ids]).decode("utf-8", "replace")


_made: dict[str, Tokenizer] = {}
wordhash.STORES.append(_made)  # other operators' tasks empty it


def tokenizer(spec: str, params: dict) -> Tokenizer:
    """One for each process and vocabulary."""
    key = hashlib.sha256(spec.encode()).hexdigest() + json.dumps(params, sort_keys=True)
    if key not in _made:
        _made[key] = Tokenizer(spec, **params)
    return _made[key]


def _sent(spark, vocabulary: str, params: dict | None):
    common.ship_package(spark)
    with open(vocabulary, encoding="utf-8") as f:  # the driver's own file; the executors get its content
        return spark.sparkContext.broadcast(f.read()), PARAMS | (params or {})


def round_trip(docs: DataFrame, vocabulary: str, text_col: str = "text", id_col: str = "doc_id", params: dict | None = None) -> DataFrame:
    """id, n_tokens, ids_sha256, decoded_sha256 of every row."""
    sent, p = _sent(common.session_of(docs), vocabulary, params)

    def rows(batches):
        import pyarrow as pa

        own = tokenizer(sent.value, p)
        for b in batches:
            got = [d for _, part in wordhash.text_pieces(b.column(1)) for d in own.digests(part)]
            cols = list(zip(*got)) if got else [[], [], []]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(cols[0], pa.int64()), pa.array(cols[1], pa.string()), pa.array(cols[2], pa.string())], names=[id_col, "n_tokens", "ids_sha256", "decoded_sha256"])
        wordhash.release(stores=False)

    df = docs.select(id_col, text_col)
    kind = df.schema[id_col].dataType.simpleString()
    return df.mapInArrow(rows, f"`{id_col}` {kind}, n_tokens long, ids_sha256 string, decoded_sha256 string")


def encode(docs: DataFrame, vocabulary: str, text_col: str = "text", params: dict | None = None) -> DataFrame:
    """docs with tokens (array<int>): the ids of each whole text."""
    sent, p = _sent(common.session_of(docs), vocabulary, params)
    from pyspark.sql.types import ArrayType, IntegerType, StructField, StructType

    names, k = [*docs.columns, "tokens"], docs.columns.index(text_col)

    def rows(batches):
        import pyarrow as pa

        own = tokenizer(sent.value, p | {"form": "packed"})
        for b in batches:
            for at, part in wordhash.text_pieces(b.column(k), 250_000):
                packs = own.packs(part)
                ends = np.concatenate(([0], np.cumsum([len(x) // 4 for x in packs]))).astype(np.int32)
                ids = pa.ListArray.from_arrays(pa.array(ends), pa.array(np.frombuffer(b"".join(packs), np.int32)))
                yield pa.RecordBatch.from_arrays([*b.slice(at, len(part)).columns, ids], names=names)
        wordhash.release(stores=False)

    return docs.mapInArrow(rows, StructType([*docs.schema.fields, StructField("tokens", ArrayType(IntegerType()))]))


def default_vocabulary() -> str:
    from paretojoin import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


def op8_bpe(spark, sf_dir: str) -> DataFrame:
    return round_trip(common.table(spark, sf_dir, "documents"), default_vocabulary())
