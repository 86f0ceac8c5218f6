"""WARC archives: writing with revisit records, reading back, and an externally merged capture index.

Writing is Spark's text sink: a value is a record's head and block, the line separator the record's end,
so every part file is a WARC file, committed by Spark and safe against lost executors. With compression
"gzip" a file is one member and offsets count from its inflated start; with "none" they can be sought.
Pages of `large_bytes` or more go to files of their own with fewer records, so a file's size is bounded by
its largest records and not by the number of pages. Files are inflated and parsed as streams, one record
in memory at a time.

Reading turns each file into a run of captures sorted by URL key and time, and runs are tables in the shared
folder. Merging deals every run's slices to ranges of keys; within a range a loser tree takes the next capture
from the heads of its slices, which stay packed as Arrow batches and are never sorted anew (a slice that comes
in several blocks is as many runs). The ranges follow each other: one global order. A URL with a third of all
captures is split by time and page.

Defined results: null html is an empty payload; a null URL has no target header and an empty key; a null
page id is written as none and read as null, and can be no response to others unless all are null; rows
with equal id and payload are all responses if theirs is the largest id. Ids may be any 64-bit numbers.
Other columns are ignored.
"""

from __future__ import annotations

import gzip
import hashlib
import io
import math
import re
from collections.abc import Iterable, Iterator

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common

END = "\r\n\r\n"
REVISIT = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
#: Captures get times from their ids, `epoch` and up to `span` seconds later, as the pages have none.
PARAMS = {"min_revisit_bytes": 1000, "records_per_file": 5000, "large_bytes": 65_536, "large_per_file": 200, "compression": "gzip", "rows_per_range": 50_000, "max_broadcast": 500_000, "epoch": 1_700_000_000, "span": 1_000_000_000}

RUNS = "run string, url_key string, stamp string, page_id long, path string, offset long, length long, record_type string, refers_to long, payload_bytes long, payload_digest string"
NAMES = [x.split()[0] for x in RUNS.split(", ")]
#: What captures are ordered by; a null page comes last.
ORDER = ("url_key", "stamp", "page_id", "path", "offset")


class LoserTree:
    """Merges sorted runs: each inner node keeps the loser of its match, the winner goes up."""

    def __init__(self, runs: list[Iterable]):
        self.iters = [iter(r) for r in runs]
        self.k = max(1, len(self.iters))
        self.heads = [next(it, None) for it in self.iters] or [None]
        self.tree = [-1] * self.k
        for i in range(self.k):
            self._play(i)

    def _beats(self, a: int, b: int) -> bool:
        x, y = self.heads[a], self.heads[b]
        if x is None or y is None:
            return x is not None
        return (x, a) < (y, b)

    def _play(self, i: int) -> None:
        at = (i + self.k) // 2
        while at > 0:
            other = self.tree[at]
            if other < 0:  # still being built: wait here for an opponent
                self.tree[at] = i
                return
            if self._beats(other, i):
                self.tree[at], i = i, other
            at //= 2
        self.tree[0] = i

    def __iter__(self) -> Iterator:
        while True:
            i = self.tree[0]
            if i < 0 or self.heads[i] is None:
                return
            yield self.heads[i]
            self.heads[i] = next(self.iters[i], None)
            self._play(i)


def url_key(url: str) -> str:
    """Host labels from the top down, then the rest, lower-cased: captures of a site stand together."""
    m = re.match(r"[^:/?#]*://([^/?#]*)(.*)$", url, re.S)
    if not m:
        return url.lower()
    return (",".join(reversed(m[1].split("."))) + ")" + m[2]).lower()


def records(pages: DataFrame, params: dict) -> DataFrame:
    """A row for each page: value, the record without its end."""
    df = pages.select("page_id", "url", F.coalesce("html", F.lit("")).alias("html"))
    df = df.withColumns({"bytes": F.octet_length("html").cast("long"), "same": F.sha2("html", 256)})
    shared = df.where(F.col("bytes") >= params["min_revisit_bytes"]).groupBy("same").agg(F.max("page_id").alias("first"), F.count("*").alias("n")).where((F.col("n") > 1) & F.col("first").isNotNull()).drop("n")
    shared = common.cut(shared, "warc-shared")
    if shared.count() <= params["max_broadcast"]:
        shared = F.broadcast(shared)
    df = df.join(shared, "same", "left")
    revisit = F.col("first").isNotNull() & ~F.col("page_id").eqNullSafe(F.col("first"))
    page = lambda c: F.concat(F.lit("<urn:x-page:"), F.coalesce(F.col(c).cast("string"), F.lit("none")), F.lit(">"))
    http = F.concat(F.lit("HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: "), F.col("bytes").cast("string"), F.lit(END))
    block = F.concat(http, F.when(revisit, F.lit("")).otherwise(F.col("html")))
    when = F.date_format(F.timestamp_seconds(F.lit(params["epoch"]) + F.pmod(F.coalesce(F.col("page_id"), F.lit(0)).cast("long"), F.lit(params["span"]).cast("long"))), "yyyy-MM-dd'T'HH:mm:ss'Z'")
    url = F.regexp_replace("url", r"[\x00-\x20\x7F]", "%20")

    def head(name: str, value: Column) -> Column:
        return F.concat(F.lit(f"{name}: "), value)

    lines = F.concat_ws(
        "\r\n",
        F.lit("WARC/1.1"),
        head("WARC-Type", F.when(revisit, "revisit").otherwise("response")),
        head("WARC-Record-ID", page("page_id")),
        head("WARC-Date", when),
        head("WARC-Target-URI", url),  # concat_ws leaves a null out
        head("WARC-Payload-Digest", F.concat(F.lit("sha1:"), F.sha1("html"))),
        F.when(revisit, head("WARC-Profile", F.lit(REVISIT))),
        F.when(revisit, head("WARC-Refers-To", page("first"))),
        F.when(revisit, head("X-Payload-Length", F.col("bytes").cast("string"))),
        F.lit("Content-Type: application/http; msgtype=response"),
        head("Content-Length", F.octet_length(block).cast("string")),
    )
    return df.select(F.concat(lines, F.lit(END), block).alias("value"), (F.col("bytes") >= params["large_bytes"]).alias("large"))


def write(pages: DataFrame, path: str, params: dict | None = None) -> None:
    """Archives under path/small and path/large."""
    p = PARAMS | (params or {})
    df = records(pages, p)
    for name, own, most in (("small", ~F.col("large"), p["records_per_file"]), ("large", F.col("large"), p["large_per_file"])):
        df.where(own).select("value").write.option("lineSep", END).option("compression", p["compression"]).option("maxRecordsPerFile", most).text(f"{path}/{name}")


def _line(stream: io.BufferedIOBase) -> bytes:
    line = stream.readline()
    if not line.endswith(b"\r\n"):
        raise ValueError("a header line has no end")
    return line[:-2]


def parse(raw: bytes) -> Iterator[tuple[int, int, dict[str, str], bytes]]:
    """(offset, length, headers, block) of each record of a file, one in memory at a time."""
    packed = raw[:2] == b"\x1f\x8b"
    stream = io.BufferedReader(gzip.GzipFile(fileobj=io.BytesIO(raw)), 1 << 16) if packed else io.BytesIO(raw)
    at = 0
    while first := stream.readline():
        if not first.startswith(b"WARC/"):
            raise ValueError(f"no WARC record at {at}")
        head, size = {}, len(first)
        while line := _line(stream):
            name, value = line.decode().split(": ", 1)
            head[name] = value
            size += len(line) + 2
        length = int(head["Content-Length"])
        block = stream.read(length)
        if len(block) != length or stream.read(4) != b"\r\n\r\n":
            raise ValueError(f"the record at {at} has no end")
        size += 2 + length + 4
        yield at, size, head, block
        at += size


def _page(uri: str | None) -> int | None:
    value = uri.rpartition(":")[2].rstrip(">") if uri else "none"
    return None if value == "none" else int(value)


def captures(path: str, raw: bytes) -> list[tuple]:
    """The captures of a file as a sorted run."""
    out = []
    for offset, length, head, block in parse(raw):
        digest = head["WARC-Payload-Digest"].partition(":")[2]
        kind, size = head["WARC-Type"], head.get("X-Payload-Length")
        if kind == "response":
            payload = memoryview(block)[block.index(b"\r\n\r\n") + 4 :]
            size, found = len(payload), hashlib.sha1(payload).hexdigest()
            if found != digest:
                raise ValueError(f"{path} at {offset}: digest {digest}, payload {found}")
        url = head.get("WARC-Target-URI", "")
        page = _page(head["WARC-Record-ID"])
        out.append((path, url_key(url), head["WARC-Date"], page, path, offset, length, kind, _page(head.get("WARC-Refers-To")), int(size), digest))
    return sorted(out, key=lambda r: rank(*(r[NAMES.index(c)] for c in ORDER)))


def rank(url_key: str, stamp: str, page: int | None, path: str, offset: int) -> tuple:
    return url_key, stamp, page is None, page or 0, path, offset


def _packed(rows: list[tuple]):
    """Rows as an Arrow batch; whole numbers stay whole numbers beside nulls."""
    import pyarrow as pa

    kinds = [pa.string() if x.endswith(" string") else pa.int64() for x in RUNS.split(", ")]
    cols = list(zip(*rows)) if rows else [()] * len(NAMES)
    return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, kinds, strict=True)], names=NAMES)


def read_runs(spark: SparkSession, path: str) -> DataFrame:
    """One sorted run for each archive file under path."""
    common.ship_package(spark)

    def rows(batches):
        for b in batches:
            for i in range(b.num_rows):
                run = captures(b.column(0)[i].as_py(), b.column(1)[i].as_buffer().to_pybytes())
                for k in range(0, len(run), 10_000):
                    yield _packed(run[k : k + 10_000])

    files = spark.read.format("binaryFile").option("recursiveFileLookup", "true").load(path)
    return files.select("path", "content").mapInArrow(rows, RUNS)


def _slices(batches: list) -> list[tuple[int, int, int]]:
    """(batch, first, end) of the longest stretches of one run in rising order."""
    out: list[tuple[int, int, int]] = []
    for k, b in enumerate(batches):
        run, keys = b.column("run").to_pylist(), list(_keys(b, 0, b.num_rows))
        first = 0
        for i in range(1, b.num_rows + 1):
            if i == b.num_rows or run[i] != run[i - 1] or keys[i] < keys[i - 1]:
                out.append((k, first, i))
                first = i
    return out


def _keys(batch, first: int, end: int) -> Iterator[tuple]:
    return map(rank, *(batch.column(c).slice(first, end - first).to_pylist() for c in ORDER))


def merge_runs(runs: DataFrame, rows_per_range: int) -> DataFrame:
    """All captures, in one order over the partitions: ranges of keys, each merged by a loser tree."""
    spark = common.session_of(runs)
    common.ship_package(spark)
    n = max(1, math.ceil(runs.count() / rows_per_range))
    ranged = runs.select(*NAMES).repartitionByRange(n, *[F.col(c).asc_nulls_last() for c in ORDER])

    def merged(batches):
        import pyarrow as pa

        held = [b.slice(a, 1000) for b in batches for a in range(0, b.num_rows, 1000)]  # packed, and unpacked a piece at a time

        def heads(k: int, first: int, end: int) -> Iterator[tuple]:
            return ((key, k, i) for i, key in zip(range(first, end), _keys(held[k], first, end), strict=True))

        whole = pa.Table.from_batches(held) if held else None
        starts = [0]
        for b in held:
            starts.append(starts[-1] + b.num_rows)
        out: list[int] = []
        for _, k, i in LoserTree([heads(*s) for s in _slices(held)]):
            out.append(starts[k] + i)
            if len(out) == 10_000:
                yield from whole.take(pa.array(out)).to_batches()
                out = []
        if out:
            yield from whole.take(pa.array(out)).to_batches()

    return ranged.mapInArrow(merged, RUNS)


def capture_history(pages: DataFrame, path: str | None = None, params: dict | None = None) -> DataFrame:
    """Writes pages (page_id, url, html) to archives, reads them back, and returns the merged index."""
    p = PARAMS | (params or {})
    spark = common.session_of(pages)
    path = path or common.scratch(spark, "warc")
    write(pages, path, p)
    runs = common.cut(read_runs(spark, path), "warc-runs", wide=False)
    return merge_runs(runs, p["rows_per_range"])


def op5_warc(spark, sf_dir: str) -> DataFrame:
    return capture_history(common.table(spark, sf_dir, "pages")).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


ORACLE = """
WITH p AS (SELECT page_id, coalesce(html, '') AS h FROM pages),
d AS (SELECT page_id, strlen(h) AS payload_bytes, sha1(h) AS payload_digest, sha256(h) AS s FROM p),
w AS (SELECT s, max(page_id) AS first FROM d WHERE payload_bytes >= 1000 GROUP BY s)
SELECT page_id, payload_bytes, payload_digest,
       CASE WHEN first IS NULL OR first = page_id THEN 'response' ELSE 'revisit' END AS record_type,
       CASE WHEN first IS NULL OR first = page_id THEN NULL ELSE first END AS refers_to
FROM d LEFT JOIN w USING (s)
"""
