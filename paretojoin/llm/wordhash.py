"""Word and shingle hashes of whole batches, in numpy over code points."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np

_tables: dict[str, np.ndarray] = {}
_M1, _M2, _M3 = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit numbers that spreads every bit."""
    x = (x ^ (x >> np.uint64(30))) * _M2
    x = (x ^ (x >> np.uint64(27))) * _M3
    return x ^ (x >> np.uint64(31))


def signs(kind: str) -> np.ndarray:
    """For each code point 0 (a gap) or the number that stands for it.

    gaps: words are runs of anything but \\x20 and \\x09-\\x0D, A-Z in lower case.
    alnum: words are runs of letters and digits, all in lower case.
    """
    if kind not in _tables:
        if kind == "gaps":
            t = np.arange(1, 0x110001, dtype=np.uint32)
            t[65 + 0 : 91] += 32
            t[[0x20, *range(9, 14)]] = 0
        else:
            t = np.zeros(0x110000, np.uint32)
            for c in range(0x110000):
                ch = chr(c)
                if ch.isalnum():
                    low = ch.lower()
                    t[c] = 1 + (ord(low) if len(low) == 1 else c)
        _tables[kind] = t
    return _tables[kind]


def powers(base: np.uint64, n: int) -> np.ndarray:
    out = np.full(max(1, n), base, np.uint64)
    out[0] = 1
    return np.multiply.accumulate(out)


def words(texts: list[str], kind: str) -> tuple[np.ndarray, np.ndarray]:
    """(hash of each word, number of words before each text and in all)."""
    joined = " ".join(texts) + " "
    value = signs(kind)[np.frombuffer(joined.encode("utf-32-le", "surrogatepass"), np.uint32)]
    ends = np.cumsum(np.fromiter((len(t) + 1 for t in texts), np.int64, len(texts)))
    inside = value > 0
    edge = np.diff(inside.astype(np.int8), prepend=0)
    first = np.flatnonzero(edge == 1)
    stop = np.flatnonzero(edge == -1)  # the last sign is a gap, so each word stops
    if not len(first):
        return np.zeros(0, np.uint64), np.zeros(len(texts) + 1, np.int64)
    sizes = stop - first
    at = np.flatnonzero(inside)
    place = at - np.repeat(first, sizes)
    part = mix(value[at].astype(np.uint64) * _M1) * powers(_M1, int(sizes.max()))[place]
    starts = np.concatenate(([0], np.cumsum(sizes)[:-1]))
    hashes = mix(np.add.reduceat(part, starts) + sizes.astype(np.uint64))
    return hashes, np.concatenate(([0], np.searchsorted(first, ends)))


def runs(word_hashes: np.ndarray, width: int) -> np.ndarray:
    """Hash of the `width` words from each place on; the last places lack some and are left out."""
    n = len(word_hashes) - width + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    p = powers(_M2, width)
    out = np.zeros(n, np.uint64)
    for j in range(width):
        out += word_hashes[j : j + n] * p[j]
    return mix(out)


def shingle_sets(texts: list[str], width: int, kind: str) -> list[np.ndarray]:
    """Sorted distinct shingles of each text; a text with fewer words is one shingle, one without words none."""
    hashes, bound = words(texts, kind)
    every = runs(hashes, width)
    out = []
    for a, b in zip(bound[:-1], bound[1:], strict=True):
        if b - a >= width:
            out.append(np.unique(every[a : b - width + 1]))
        elif b > a:
            out.append(runs(hashes[a:b], b - a) ^ np.uint64(b - a))
        else:
            out.append(np.zeros(0, np.uint64))
    return out


def pieces(texts: list[str], most: int = 1_000_000) -> Iterator[list[str]]:
    """Lists of texts of about `most` code points together; a longer text stands alone."""
    part: list[str] = []
    n = 0
    for t in texts:
        if part and n + len(t) > most:
            yield part
            part, n = [], 0
        part.append(t)
        n += len(t)
    if part:
        yield part


def text_pieces(column, most: int = 1_000_000, rows: int = 256) -> Iterator[tuple[int, list[str]]]:
    """(first row, texts) of an Arrow column (or list), about `most` code points at a time: the batch is never held as Python strings at once."""
    at, part, n = 0, [], 0
    for a in range(0, len(column), rows):
        for t in column[a : a + rows] if isinstance(column, list) else column.slice(a, rows).to_pylist():
            t = t or ""
            if part and n + len(t) > most:
                yield at, part
                at, part, n = at + len(part), [], 0
            part.append(t)
            n += len(t)
    if part:
        yield at, part


#: What operators keep for the life of a worker, and can make again.
STORES: list[dict] = []


def release(stores: bool = True) -> None:
    """Gives freed memory back to the system, as idle workers share a machine with the JVM; stores of other operators go first."""
    import ctypes
    import gc

    import pyarrow as pa

    for s in STORES if stores else []:
        s.clear()
    gc.collect()
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):  # another C library
        pass
