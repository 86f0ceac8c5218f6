"""The layered Pareto joins (one-sided, two-sided), the one-shot join, and what they share.

A layered join stores each side once, a folder for each layer and each file ordered by region, so a step reads
its layer alone and passes over row groups of dead regions. A step is two jobs: the join, thinned by known results and
to local skylines on its way into a table; and the vectors of that table, from which the driver tells results
and marks. Beyond MAX_DRIVER rows the results of a step are told by the executors.
"""

from __future__ import annotations

import time
import uuid
from collections.abc import Callable, Iterator
from concurrent.futures import ThreadPoolExecutor
from functools import reduce

import numpy as np
from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from ..functions.encode import Side, encode_side, z_of
from ..plans.shared import Metrics, cut, scratch
from ..plans.spec import Spec
from . import bounds as B
from .layers import Layer, extreme_point, layered
from .skyline import MAX_POINTS, by_group, local_by_group, local_skyline, sky, sky_mask, vectors, without_beaten

#: Candidates of a step that the driver judges by itself.
MAX_DRIVER = 20_000


def both(fn: Callable, *sides) -> list:
    """fn of each side, at the same time: their jobs share the executors."""
    with ThreadPoolExecutor(len(sides)) as pool:
        return list(pool.map(fn, sides))


class Run:
    """Encoded sides, found results and marks of one join."""

    def __init__(self, spec: Spec, depth: int, metrics: Metrics | None, corner: str, max_marks: int, bits: int | None = None, keep=None):
        self.spec, self.corner, self.max_marks = spec, corner, max_marks
        self.metrics = metrics if metrics is not None else Metrics()
        self.counter = spec.spark.sparkContext.accumulator(0)
        self.left, self.right = both(lambda x: encode_side(x[0], x[1], x[2], spec.scaling, spec.nulls, depth, bits, keep), (spec.left, spec.left_prefs, "l"), (spec.right, spec.right_prefs, "r"))
        self.codes = self.left.raw + self.right.raw
        self.marks = B.Marks.empty(self.left.d, self.right.d)
        self.found: list[DataFrame] = []
        #: Vectors of the results so far, as long as they are few enough to go everywhere; else None.
        self.points: np.ndarray | None = np.zeros((0, len(self.codes)))
        self.n_found = 0

    def join(self, left: DataFrame, right: DataFrame) -> DataFrame:
        return self.spec.joined(left, right)

    def reduce(self, candidates: DataFrame) -> tuple[DataFrame, int, int]:
        """(what of the candidates no candidate or earlier result dominates, its rows, candidates); marks are taken from it."""
        seen, kept = Observation(), Observation()
        out = candidates.observe(seen, F.count(F.lit(1)).alias("n"))
        if self.points is None:
            for old in self.found:  # an earlier layer's results are final, so only new rows can fall
                out = cut(beaten_by(out, old, self.codes, self.counter), "pj-fresh")
        out = local_skyline(out, self.codes, self.counter, self.points)
        left = cut(out.observe(kept, F.count(F.lit(1)).alias("n")), "pj-new")
        n, joined = kept.get["n"], seen.get["n"]
        if n > MAX_DRIVER:
            left = cut(sky(left, self.codes, self.counter), "pj-new")
            n = left.count()
            self.points = np.concatenate((self.points, vectors(left, self.codes))) if self.points is not None and len(self.points) + n <= MAX_POINTS else None
            self._mark(B.collect_marks(left, self.left, self.right, self.max_marks))
        elif n:
            rows = _numbers(left, B.mark_columns(self.left, self.right))
            mask, checks = sky_mask(rows[:, : len(self.codes)])
            self.counter.add(checks)
            rows = rows[mask]
            if not mask.all():
                left = without_beaten(left, self.codes, rows[:, : len(self.codes)])
            n = len(rows)
            self.points = np.concatenate((self.points, rows[:, : len(self.codes)])) if self.points is not None and len(self.points) + n <= MAX_POINTS else None
            self._mark(B.marks_of(rows, self.left, self.right, self.max_marks))
        return left, n, joined

    def _mark(self, got: B.Marks) -> None:
        every = self.marks.plus(got)
        keep = set()
        for tag in ("l", "r"):
            point, _, bound = every.side(tag)
            keep |= set(B.reduce_marks(point, bound, self.max_marks).tolist())
        at = sorted(keep)
        self.marks = B.Marks(*(x[at] for x in every.__dict__.values()))

    def add(self, new: DataFrame, n: int) -> None:
        if n:
            self.found.append(new)
            self.n_found += n

    def result(self) -> DataFrame:
        cols = self.spec.columns
        if not self.found:
            return self.join(self.left.df.limit(0), self.right.df.limit(0)).select(*cols)
        return reduce(lambda a, b: a.unionByName(b), [p.select(*cols) for p in self.found])

    def close(self, began: float) -> None:
        m = self.metrics
        m.point_checks, m.result_rows, m.run_s = self.counter.value, self.n_found, time.time() - began


def _numbers(df: DataFrame, cols: list[str]) -> np.ndarray:
    """Columns of a table of checked size."""
    found = df.select(*cols).toArrow()
    return np.stack([found.column(c).to_numpy().astype(float) for c in cols], axis=1) if found.num_rows else np.zeros((0, len(cols)))


class Stored:
    """A side in layers on disk, with what is known of its layers and regions.

    storage: layers, a folder for each layer, files ordered by region; bucketed, a table dealt by key hash and ordered
    by layer and region, so that the joins of all steps go without a shuffle.
    """

    def __init__(self, side: Side, layering: str, first: int | None, growth: int, storage: str, keys: list[str], buckets: int):
        own = layered(side, layering, first, growth)
        layer, region = own.col("layer"), own.col("region")
        spark = own.df.sparkSession
        self.table = None
        if storage == "bucketed":
            self.table = f"pj_{own.tag}_{uuid.uuid4().hex}"
            own.df.write.bucketBy(buckets, *keys).sortBy(layer, region).option("path", scratch(spark, "pj-bucketed")).saveAsTable(self.table)
            df = spark.table(self.table)
        elif storage == "layers":
            path = scratch(spark, f"pj-{own.tag}")
            own.df.withColumn("_folder", F.col(layer)).sortWithinPartitions("_folder", region).write.partitionBy("_folder").parquet(path)
            df = spark.read.schema(own.df.withColumn("_folder", F.col(layer)).schema).parquet(path)
        else:
            raise ValueError(f"no storage {storage}")
        self.side = Side(df, own.raw, own.tag, own.bits, own.depth, own.rows)
        self.storage = storage
        rows = B.region_stats(self.side, layer).collect()
        self.stats = B.regions_of(rows, own.d)
        by: dict[int, list] = {}
        for r in rows:
            old = by.get(r[layer])
            by[r[layer]] = [r["n"], r["layer"], r["bottom"]] if old is None else [old[0] + r["n"], max(old[1], r["layer"]), min(old[2], r["bottom"])]
        self.layers = [Layer(k, *by[k]) for k in sorted(by)]

    @property
    def number(self):
        """The column that tells layers apart when reading."""
        return F.col("_folder" if self.storage == "layers" else self.side.col("layer"))

    def read(self, where=None, live: list[int] | None = None) -> DataFrame:
        df = self.side.df if where is None else self.side.df.where(where)
        if live is not None and len(live) < len(self.stats.prefix):
            df = df.where(F.col(self.side.col("region")).isin(live))  # at most 2^depth numbers; reaches the scan as a filter
        return df.drop("_folder")

    def drop(self) -> None:
        if self.table:
            self.side.df.sparkSession.sql(f"DROP TABLE IF EXISTS {self.table}")


class Book:
    """The bounds of one side's regions, as found results come in.

    flat: all occupied regions at once. trie: the binary trie, whose cells are lossy, so a mark counts one cell
    lower; it answers the stop test by a look-up.
    """

    def __init__(self, stored: Stored, kind: str, corner: str, lossless: bool):
        self.side, self.stats, self.kind, self.corner, self.lossless = stored.side, stored.stats, kind, corner, lossless
        self.bound = np.full(len(self.stats.prefix), -np.inf)
        self.trie = B.BoundTrie(self.side.d, self.side.bits, self.side.depth) if kind == "trie" else None
        self.marks = B.Marks.empty(0, 0)
        self.checks = 0

    def take(self, marks: B.Marks) -> None:
        self.marks = marks
        if self.trie is None:
            self.bound, checks = B.flat_bounds(self.stats, self.side, marks, self.corner, self.lossless)
            self.checks += checks
            return
        _, scaled, bound = marks.side(self.side.tag)
        most = (1 << self.side.bits) - 1
        for cell, u in zip(np.clip(np.floor(scaled * (most + 1)), 0, most).astype(int).tolist(), bound.tolist(), strict=True):
            self.trie.mark([c - 1 for c in cell], u)
        found = dict(self.trie.leaf_bounds(self.side.depth))
        self.bound = np.array([-np.inf if found[int(p)] is None else found[int(p)] for p in self.stats.prefix])
        self.checks = self.trie.checks

    def live(self, top: float) -> list[int]:
        return B.live_regions(self.stats, self.bound, top)

    def size(self) -> tuple[int, int]:
        return self.trie.size() if self.trie is not None else (len(self.bound), self.bound.nbytes)

    def can_stop(self, top: float, other_top: float) -> bool:
        """Whether nothing of this side from `top` down can win with anything of the other from `other_top` down."""
        if not len(self.marks):
            return False
        if self.trie is not None:
            return trie_can_stop(self.trie, top, other_top)
        return can_stop(self.marks, self.side.tag, top, other_top)


def beaten_by(df: DataFrame, by: DataFrame, codes: list[str], counter=None) -> DataFrame:
    """Rows of df that no row of `by` dominates; `by` goes out in blocks of a bounded size."""
    n = by.count()
    blocks = max(1, -(-n // MAX_POINTS))
    for k in range(blocks):
        part = by if blocks == 1 else by.where(F.pmod(F.xxhash64(*codes), F.lit(blocks)) == k)
        df = without_beaten(df, codes, vectors(part, codes), counter)
    return df


def one_sided_preferences(spec: Spec, counter=None) -> DataFrame:
    """All preferences on one table: rows with a partner, their skyline, then their partners."""
    from ..functions.encode import coded

    on_left = bool(spec.left_prefs)
    df, codes = coded(spec.left if on_left else spec.right, spec.left_prefs or spec.right_prefs, spec.nulls, "l")
    other = spec.right if on_left else spec.left
    pairs = [(a, b) if on_left else (b, a) for a, b in spec.on]
    keys = other.select(*[F.col(b).alias(f"_k{i}") for i, (_, b) in enumerate(pairs)]).distinct()
    partnered = df.join(keys, reduce(lambda x, y: x & y, [F.col(a) == F.col(f"_k{i}") for i, (a, _) in enumerate(pairs)]), "left_semi")
    best = sky(partnered, codes, counter).drop(*codes)
    return (spec.joined(best, spec.right) if on_left else spec.joined(spec.left, best)).select(*spec.columns)


def swapped(spec: Spec) -> Spec:
    return Spec(spec.right, spec.left, [(b, a) for a, b in spec.on], spec.right_prefs, spec.left_prefs, spec.nulls, spec.scaling, spec.lossless)


def nothing_to_prune(new: int, joined: int, share: float) -> bool:
    """Whether so much of what was joined is a result that no bound can help."""
    return joined > 0 and new > share * joined


def iter_onesided(spec: Spec, depth: int = 5, layering: str = "batched", corner: str = "tight", merge: str = "global", bookkeeping: str = "flat", first: int | None = None, growth: int = 4, max_marks: int = 500, bits: int | None = None, regions: bool = True, refresh: str = "always", storage: str = "layers", buckets: int = 16, skip_share: float = 0.9, metrics: Metrics | None = None) -> Iterator[DataFrame]:
    """Results layer by layer of the left table; what a layer gives is final.

    refresh: always looks live regions up for each layer; on_change keeps the last list until a bound has
    changed, which is safe, as live regions only get fewer, and joins more.

    merge: global marks after the layer's rows met all results; local marks by the layer's own skyline first.
    bookkeeping: flat (bounds for all occupied regions at once) or trie. storage: as in Stored.
    skip_share: once more than this share of a layer's joined rows are results, regions are asked no more.
    """
    t = time.time()
    run = Run(spec, depth, metrics, corner if bookkeeping == "flat" else "grid", max_marks, bits, lambda df: cut(df, "pj-side"))
    m = run.metrics
    m.method = m.method or "onesided"
    keys = [[a for a, _ in spec.on], [b for _, b in spec.on]]
    outer, inner = both(lambda x: Stored(x[0], x[1], first, growth, storage, x[2], buckets), (run.left, layering, keys[0]), (run.right, "none", keys[1]))
    book = Book(inner, bookkeeping, run.corner, spec.lossless)
    m.prepare_s = time.time() - t
    began = time.time()
    live, changed = inner.stats.prefix.tolist(), False
    for layer in outer.layers:
        if regions and (changed or refresh == "always"):
            live, changed = book.live(layer.top), False
        m.rounds.append({"layer": layer.number, "top": layer.top, "rows": layer.rows, "live": len(live), "dead_rows": int(inner.stats.rows[~np.isin(inner.stats.prefix, live)].sum())})
        m.rows_scanned += layer.rows
        if not live:
            continue  # every later layer has a smaller top: nothing is live there either
        cand = run.join(outer.read(outer.number == layer.number), inner.read(live=live))
        if merge == "local":
            cand = cut(sky(cand, run.codes, run.counter), "pj-layer")
        new, n, joined = run.reduce(cand)
        m.join_rows += joined
        run.add(new, n)
        changed = changed or n > 0
        if nothing_to_prune(n, joined, skip_share):
            regions, live = False, inner.stats.prefix.tolist()
        if n and regions:
            book.take(run.marks)
            m.region_checks, (m.trie_nodes, m.trie_bytes) = book.checks, book.size()
        if n:
            yield new.select(*spec.columns)
        run.close(began)
    run.close(began)
    if not run.found:
        yield run.result()


def onesided_join(spec: Spec, outer: str = "left", **opts) -> DataFrame:
    """One-sided layered join: the outer side in layers, the inner side pruned by regions."""
    if not spec.left_prefs or not spec.right_prefs:
        return one_sided_preferences(spec)
    if outer == "smaller":
        outer = "left" if spec.left.count() <= spec.right.count() else "right"
    own = spec if outer == "left" else swapped(spec)
    parts = list(iter_onesided(own, **opts))
    return reduce(lambda a, b: a.unionByName(b), parts).select(*spec.columns)


def can_stop(marks: B.Marks, side: str, top: float, other_top: float) -> bool:
    """Whether nothing that remains can win: a result beats the extreme point of this side and covers the other's current top."""
    _, scaled, bound = marks.side(side)
    return bool(len(scaled)) and bool(((scaled > np.array(extreme_point(top, scaled.shape[1]))).all(axis=1) & (bound > other_top)).any())


def trie_can_stop(trie: B.BoundTrie, top: float, other_top: float) -> bool:
    """The same test as a look-up: the bound that holds for the cell of the extreme point lies above the other side's top."""
    most = (1 << trie.bits) - 1
    cell = min(most, max(0, int(top * (most + 1))))
    u = trie.bound_at(z_of(extreme_point(cell, trie.d), trie.bits))
    return u is not None and u > other_top


def iter_twosided(spec: Spec, depth: int = 9, layering: str = "batched", corner: str = "tight", stop: str = "global", cross_mark: bool = False, avoid_rejoin: bool = True, bookkeeping: str = "flat", first: int | None = None, growth: int = 4, max_marks: int = 500, bits: int | None = None, early_stop: bool = True, storage: str = "layers", buckets: int = 16, skip_share: float = 0.9, metrics: Metrics | None = None) -> Iterator[DataFrame]:
    """Both sides in layers by turns; each side's regions are pruned by the results of the other's steps.

    A pair belongs to the round of its earlier layer, so no pair is joined twice. stop: global ends all at the
    first hit, independent ends that side alone. avoid_rejoin=False lets a step meet processed layers again,
    for comparing costs: what comes again is told by its layers and left out of the results. bookkeeping, storage and
    skip_share are those of the one-sided join; a trie is kept for each side.
    """
    t = time.time()
    run = Run(spec, depth, metrics, corner if bookkeeping == "flat" else "grid", max_marks, bits, lambda df: cut(df, "pj-side"))
    m = run.metrics
    m.method = m.method or "twosided"
    keys = {"l": [a for a, _ in spec.on], "r": [b for _, b in spec.on]}
    stored = dict(zip("lr", both(lambda side: Stored(side, layering, first, growth, storage, keys[side.tag], buckets), run.left, run.right)))
    books = {tag: Book(stored[tag], bookkeeping, run.corner, spec.lossless) for tag in "lr"}
    m.prepare_s = time.time() - t
    began = time.time()
    open_, rounds, prune = {"l", "r"}, max(len(x.layers) for x in stored.values()), True
    for i in range(rounds):
        for tag, other in (("l", "r"), ("r", "l")):
            own, theirs = stored[tag], stored[other]
            if tag not in open_ or i >= len(own.layers):
                continue
            layer: Layer = own.layers[i]
            # the other side's current top: its first layer that is not processed
            j = i if tag == "l" else i + 1
            left_over = theirs.layers[j].top if j < len(theirs.layers) else -np.inf
            if early_stop and books[tag].can_stop(layer.top, left_over):
                m.rounds.append({"layer": i, "side": tag, "stopped": True})
                open_ = set() if stop == "global" else open_ - {tag}
                continue
            m.rows_scanned += layer.rows
            live = books[other].live(layer.top)
            m.rounds.append({"layer": i, "side": tag, "top": layer.top, "rows": layer.rows, "live": len(live)})
            if not live:
                continue
            fresh = F.col(theirs.side.col("layer")) >= j
            mine, rest = own.read(own.number == i), theirs.read(theirs.number >= j if avoid_rejoin else None, live)
            cand = run.join(mine, rest) if tag == "l" else run.join(rest, mine)
            if not avoid_rejoin:
                m.join_rows += cand.where(~fresh).count()
                cand = cand.where(fresh)
            new, n, joined = run.reduce(cand)
            m.join_rows += joined
            run.add(new, n)
            if nothing_to_prune(n, joined, skip_share):
                prune = False
            if n and prune:
                for s in ("l", "r") if cross_mark else (other,):
                    books[s].take(run.marks)
                m.region_checks = sum(b.checks for b in books.values())
                m.trie_nodes, m.trie_bytes = (sum(x) for x in zip(*(b.size() for b in books.values())))
            if n:
                yield new.select(*spec.columns)
            run.close(began)
        if not open_:
            break
    run.close(began)
    if not run.found:
        yield run.result()


def twosided_join(spec: Spec, **opts) -> DataFrame:
    """Two-sided layered join with an early end on both inputs."""
    if not spec.left_prefs or not spec.right_prefs:
        return one_sided_preferences(spec)
    return reduce(lambda a, b: a.unionByName(b), list(iter_twosided(spec, **opts)))


def probe(run: Run, left: Side, right: Side, rows: int, tries: int = 4) -> float:
    """Results among the best rows of each side and their partners, as marks; returns their share of what was joined.

    The best rows are taken first and their keys, few enough to go everywhere, look for partners in one narrow scan of
    the other side; where none has one, eight times as many are taken, `tries` times.
    """
    on = run.spec.on
    names = [[p[i] for p in on] for i in (0, 1)]
    for k in range(tries):
        tops = both(lambda s: cut(s.df.orderBy(F.desc(s.col("max")), F.desc(s.col("min"))).limit(rows * 8**k), "pj-top"), left, right)
        cand = run.join(F.broadcast(tops[0]), right.df).unionByName(run.join(left.df, F.broadcast(tops[1])))
        need = [*dict.fromkeys([*names[0], *names[1]])]
        cols = [c for c in dict.fromkeys([*B.mark_columns(left, right), "_l_min", "_r_min", *need]) if c in cand.columns]
        seen, kept = Observation(), Observation()
        thin = local_skyline(cand.select(*cols).observe(seen, F.count(F.lit(1)).alias("n")), run.codes, run.counter)
        found = cut(thin.observe(kept, F.count(F.lit(1)).alias("n")), "pj-probe")
        n = kept.get["n"]
        if n <= MAX_DRIVER:
            got = _numbers(found, B.mark_columns(left, right))
            got = got[sky_mask(got[:, : len(run.codes)])[0]] if len(got) else got
            n = len(got)
            marks = B.marks_of(got, left, right, run.max_marks)
        else:
            marks = B.collect_marks(found, left, right, run.max_marks)
        if len(marks):
            run.marks = run.marks.plus(marks)
            return n / seen.get["n"]
    return 0.0


def pair_fixpoint(ls: B.Regions, rs: B.Regions, lb: np.ndarray, rb: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Live regions of both sides: a region lives while some live region of the other side is not settled with it."""
    settled = (ls.layer[:, None] < rb[None, :]) | (rs.layer[None, :] < lb[:, None])
    left, right = np.ones(len(ls.prefix), bool), np.ones(len(rs.prefix), bool)
    while True:
        l2, r2 = (~settled & right[None, :]).any(axis=1) & left, (~settled & left[:, None]).any(axis=0) & right
        if (l2 == left).all() and (r2 == right).all():
            return left, right
        left, right = l2, r2


def alive(ls: B.Regions, rs: B.Regions, lb: np.ndarray, rb: np.ndarray) -> float:
    """About how much of the join the bounds leave: the share of pairs of rows whose regions are not settled with each other."""
    settled = (ls.layer[:, None] < rb[None, :]) | (rs.layer[None, :] < lb[:, None])
    weight = ls.rows[:, None].astype(float) * rs.rows[None, :]
    return float(weight[~settled].sum() / weight.sum()) if weight.sum() else 0.0


def few_vectors(left: Side, right: Side, rows: float) -> Side | None:
    """The side with fewer distinct vectors, if `rows` joined rows have at least 64 for each of them."""
    n = both(lambda s: s.df.agg(F.approx_count_distinct(F.struct(*s.raw), 0.05)).first()[0], left, right)
    return (left, right)[n.index(min(n))] if min(n) * 64 <= rows else None


def by_vectors(run: Run, cand: DataFrame, few: Side) -> tuple[DataFrame, int, int]:
    """(results among the candidates, their rows, candidates), told from distinct vectors: rows with equal vectors are compared once.

    Vectors that share the part of the side with few are thinned among themselves first, so those of a weak part meet few others.
    """
    seen, kept = Observation(), Observation()
    stored = cut(cand.select(*run.spec.columns, *run.codes).observe(seen, F.count(F.lit(1)).alias("n")), "pj-candidates")
    other = run.right if few is run.left else run.left
    thin = by_group(stored.select(*run.codes).distinct(), other.raw, few.raw, counter=run.counter)
    best = cut(sky(thin, run.codes, run.counter), "pj-vectors")
    small = F.broadcast(best) if best.count() <= MAX_POINTS else best
    new = cut(stored.join(small, run.codes, "left_semi").observe(kept, F.count(F.lit(1)).alias("n")), "pj-new")
    return new, kept.get["n"], seen.get["n"]


def oneshot_join(spec: Spec, depth: int = 8, probe_rows: int = 2_000, max_marks: int = 500, group: str = "auto", bits: int | None = None, skip_share: float = 0.9, many: int = 2_000_000, metrics: Metrics | None = None) -> DataFrame:
    """Made for very large tables: a probe for bounds, two narrow scans with the bounds as filters, one join, one skyline.

    Where more than skip_share of the probe's joined rows are results, no bound can help, and the join goes without.
    Where the bounds leave more than about `many` rows and one side has few distinct vectors, the skyline is that of distinct vectors.
    """
    if not spec.left_prefs or not spec.right_prefs:
        return one_sided_preferences(spec)
    t = time.time()
    run = Run(spec, depth, metrics, "tight", max_marks, bits, lambda df: cut(df, "pj-side"))
    m = run.metrics
    m.method = m.method or "oneshot"
    left, right = run.left, run.right
    ls, rs = both(B.collect_regions, left, right)
    m.prepare_s = time.time() - t
    began = time.time()
    bounded = probe(run, left, right, probe_rows) <= skip_share
    lb, c1 = B.flat_bounds(ls, left, run.marks)
    rb, c2 = B.flat_bounds(rs, right, run.marks)
    m.region_checks = c1 + c2
    ll, rl = pair_fixpoint(ls, rs, lb, rb)
    m.rows_scanned = int(ls.rows[ll].sum() + rs.rows[rl].sum())
    m.trie_nodes, m.trie_bytes = len(lb) + len(rb), lb.nbytes + rb.nbytes
    frames = []
    for side, st, live, b in ((left, ls, ll, lb), (right, rs, rl, rb)):
        if not bounded:
            frames.append(side.df)
            continue
        # bounds ride on the rows through a table of at most 2^depth regions
        small = spec.spark.createDataFrame([(int(p), float(x)) for p, x in zip(st.prefix[live], b[live], strict=True)], f"_reg long, {side.col('bound')} double")
        frames.append(side.df.join(F.broadcast(small), F.col(side.col("region")) == F.col("_reg")).drop("_reg"))
    expected = (alive(ls, rs, lb, rb) if bounded else 1.0) * max(int(ls.rows.sum()), int(rs.rows.sum()))
    few = few_vectors(left, right, expected) if group == "auto" and expected > many else None
    if few is not None:
        for k, (side, names) in enumerate(((left, spec.left.columns), (right, spec.right.columns))):  # nothing else is dealt out
            frames[k] = frames[k].select(*names, *side.raw, *([side.col("max"), side.col("bound")] if bounded else []))
    elif group != "never":
        keys = [[a for a, _ in spec.on], [b for _, b in spec.on]]
        for k, side in enumerate((left, right)):
            frames[k] = by_group(frames[k], side.raw, keys[k], counter=run.counter) if group == "always" else local_by_group(frames[k], side.raw, keys[k], run.counter)
    cand = run.join(*frames)
    if bounded:
        cand = cand.where((F.col("_l_max") >= F.col("_r_bound")) & (F.col("_r_max") >= F.col("_l_bound")))
    run.points = np.column_stack((run.marks.left, run.marks.right))
    new, n, m.join_rows = run.reduce(cand) if few is None else by_vectors(run, cand, few)
    m.rounds.append({"live_left": int(ll.sum()), "live_right": int(rl.sum()), "regions_left": len(ll), "regions_right": len(rl), "bounded": bool(bounded)})
    run.add(new, n)
    run.close(began)
    return run.result()
