"""Single-table skylines: kernels in numpy, and their distributed plans."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.encode import coded, grid_code, fit_scaler
from ..plans.shared import cut, ship_package
from ..plans.spec import Pref, dominates

#: Vectors that may go to every executor at once; more go in several blocks.
MAX_POINTS = 100_000
#: Cells of a grid over all attributes.
MAX_CELLS = 4_096


#: Rows and points of a tile: its comparisons stay in a core's cache.
TILE = 512


def reached(rows: np.ndarray, points: np.ndarray) -> np.ndarray:
    """For each row whether some point dominates it; both are a tile at most. Attribute by attribute, in flat tables of bits."""
    hit = points[None, :, 0] >= rows[:, None, 0]
    for k in range(1, rows.shape[1]):
        hit &= points[None, :, k] >= rows[:, None, k]
    out = np.zeros(len(rows), bool)
    at = np.flatnonzero(hit.any(axis=1))
    if len(at):  # few rows: is a point that reaches one better somewhere, or only its equal?
        r, q = np.nonzero(hit[at])
        out[at[r[(points[q] > rows[at[r]]).any(axis=1)]]] = True
    return out


def beaten(rows: np.ndarray, points: np.ndarray) -> tuple[np.ndarray, int]:
    """(which rows some point dominates, comparisons made); points are read in blocks, best first, and beaten rows leave."""
    out, checks = np.zeros(len(rows), bool), 0
    if not len(points) or not len(rows):
        return out, 0
    points = points[np.argsort(-points.sum(axis=1), kind="stable")]
    live, size, at = np.arange(len(rows)), 16, 0
    while at < len(points) and len(live):
        block = points[at : at + size]
        at += size
        for a in range(0, len(live), TILE):
            part = live[a : a + TILE]
            out[part] = reached(rows[part], block)
            checks += len(part) * len(block)
        live = live[~out[live]]
        size = min(TILE, size * 4)
    return out, checks


def sky_mask(rows: np.ndarray) -> tuple[np.ndarray, int]:
    """(undominated rows, comparisons). Sorted by sum, a row can only be dominated by one before it."""
    n = len(rows)
    if n < 2:
        return np.ones(n, bool), 0
    if n <= 64:
        ge, gt = (rows[None] >= rows[:, None]).all(axis=2), (rows[None] > rows[:, None]).any(axis=2)
        return ~(ge & gt).any(axis=1), n * n
    finite = np.where(np.isfinite(rows), rows, 0)
    span = finite.max(axis=0) - finite.min(axis=0)
    with np.errstate(invalid="ignore"):
        order = np.argsort(-(np.where(np.isfinite(rows), (rows - finite.min(axis=0)) / np.where(span > 0, span, 1), np.sign(rows) * 4)).sum(axis=1), kind="stable")
    data, keep, checks = rows[order], np.zeros(n, bool), 0
    held = data[:0]
    for a in range(0, n, 1024):
        block = data[a : a + 1024]
        bad, c = beaten(block, held)
        checks += c
        good = np.flatnonzero(~bad)
        inner, c = beaten(block[good], block[good])
        checks += c
        good = good[~inner]
        keep[a + good] = True
        held = np.concatenate((held, block[good]))
    # equal scaled sums may hide a later dominator: settle among the kept
    bad, c = beaten(held, held)
    keep[np.flatnonzero(keep)[bad]] = False
    out = np.zeros(n, bool)
    out[order] = keep
    return out, checks + c


def _matrix(batch, codes: list[str]) -> np.ndarray:
    return np.stack([batch.column(c).to_numpy(zero_copy_only=False).astype(float) for c in codes], axis=1) if batch.num_rows else np.zeros((0, len(codes)))


def local_skyline(df: DataFrame, codes: list[str], counter=None, points: np.ndarray | None = None) -> DataFrame:
    """Skyline of each partition: the rows kept so far meet each batch, as sky(S + new) = sky(sky(S) + new).

    points: a few known vectors that go to every task; rows that one of them dominates fall before they meet others.
    """
    ship_package(df.sparkSession)
    sent = df.sparkSession.sparkContext.broadcast(points) if points is not None and len(points) else None

    def rows(batches):
        import pyarrow as pa

        held = None
        for b in batches:
            if not b.num_rows:
                continue
            if sent is not None:
                bad, checks = beaten(_matrix(b, codes), sent.value)
                if counter is not None:
                    counter.add(checks)
                b = b.filter(pa.array(~bad))
            both = b if held is None else pa.concat_batches([held, b])
            keep, checks = sky_mask(_matrix(both, codes))
            if counter is not None:
                counter.add(checks)
            held = both.filter(pa.array(keep))
        if held is not None:
            yield held

    return df.mapInArrow(rows, df.schema)


def without_beaten(df: DataFrame, codes: list[str], points: np.ndarray, counter=None) -> DataFrame:
    """Rows that none of the points dominates; the points are few and go to every task."""
    if not len(points):
        return df
    ship_package(df.sparkSession)
    sent = df.sparkSession.sparkContext.broadcast(points)

    def rows(batches):
        import pyarrow as pa

        for b in batches:
            bad, checks = beaten(_matrix(b, codes), sent.value)
            if counter is not None:
                counter.add(checks)
            yield b.filter(pa.array(~bad))

    return df.mapInArrow(rows, df.schema)


def vectors(df: DataFrame, codes: list[str]) -> np.ndarray:
    """Distinct code vectors; only for tables of a checked size."""
    found = df.select(*codes).distinct().toArrow()
    return np.stack([found.column(c).to_numpy().astype(float) for c in codes], axis=1) if found.num_rows else np.zeros((0, len(codes)))


def sky(df: DataFrame, codes: list[str], counter=None, max_points: int = MAX_POINTS) -> DataFrame:
    """Undominated rows. Local skylines first; then every task holds its survivors against all survivors.

    No task ever gathers all survivors: they stay dealt out and meet their vectors in blocks of max_points.
    """
    left = cut(local_skyline(df, codes, counter), "sky-local")
    parts = left.sparkSession.sparkContext.defaultParallelism
    n = left.count()
    while n > max_points:  # deal anew so that other rows meet, as long as that helps
        again = cut(local_skyline(left.repartition(max(1, n // max_points + 1, parts // 4)), codes, counter), "sky-again")
        m = again.count()
        left, (before, n) = again, (n, m)
        if n > 0.8 * before:
            break
    if n <= max_points:
        return without_beaten(left, codes, vectors(left, codes), counter)
    blocks = -(-n // max_points)
    marked = left.withColumn("_block", F.pmod(F.xxhash64(*codes), F.lit(blocks)))
    out = left
    for k in range(blocks):
        out = without_beaten(out, codes, vectors(marked.where(F.col("_block") == k), codes), counter)
        if k % 4 == 3:  # a task holds a few blocks at a time, and later blocks meet fewer rows
            out = cut(out, "sky-blocks")
    return out


def seed_points(df: DataFrame, codes: list[str], k: int) -> np.ndarray:
    """The best k rows by sum of scaled codes; any rows are sound seeds."""
    scaler = fit_scaler(df, codes)
    score = sum((scaler.scaled(i, F.col(c)) for i, c in enumerate(codes)), F.lit(0.0))
    top = np.array([list(r) for r in df.select(*codes).orderBy(F.desc_nulls_last(score)).limit(k).collect()], float).reshape(-1, len(codes))
    return top[sky_mask(top)[0]]


def antijoin(df: DataFrame, codes: list[str], counter=None, max_points: int = MAX_POINTS) -> DataFrame:
    """By the definition: rows with no dominator, a nested-loop anti-join; a yardstick.

    A dominated row has a dominator in the skyline of some partition, so only the vectors of those are joined, in
    blocks of max_points: nothing larger is broadcast or comes to the driver.
    """
    df = cut(df, "sky-rows")
    q = cut(local_skyline(df.select(*codes), codes, counter).distinct().withColumnsRenamed({c: f"_q{i}" for i, c in enumerate(codes)}), "sky-points")
    names = q.columns
    blocks = max(1, -(-q.count() // max_points))
    for k in range(blocks):
        part = q if blocks == 1 else q.where(F.pmod(F.xxhash64(*names), F.lit(blocks)) == k)
        df = df.join(F.broadcast(part), dominates([F.col(n) for n in names], [F.col(c) for c in codes]), "left_anti")
        if k % 4 == 3:
            df = cut(df, "sky-blocks")
    return df


def grid(df: DataFrame, codes: list[str], cells: int = 8, counter=None) -> DataFrame:
    """Cells over all attributes: a cell whose upper corner an occupied cell's lower corner beats is dropped whole.

    The table of occupied cells has at most MAX_CELLS rows, fewer cells an attribute being taken for many attributes.
    """
    scaler = fit_scaler(df, codes)
    most = max(1, int(MAX_CELLS ** (1 / len(codes)) + 1e-9).bit_length() - 1)
    bits = min(max(1, (cells - 1).bit_length()), most)
    names = [f"_c{i}" for i in range(len(codes))]
    placed = df.withColumns({n: grid_code(F.coalesce(scaler.scaled(i, F.col(c)), F.lit(0.0)), bits) for i, (n, c) in enumerate(zip(names, codes, strict=True))})
    occupied = vectors(placed, names)
    # cell q beats cell p outright if it is higher in every attribute
    dead = np.zeros(len(occupied), bool)
    for a in range(0, len(occupied), 256):
        dead[a : a + 256] = (occupied[None] > occupied[a : a + 256, None]).all(axis=2).any(axis=1)
    live = df.sparkSession.createDataFrame([tuple(int(v) for v in c) for c in occupied[~dead]], ", ".join(f"{n} long" for n in names))
    return sky(placed.join(F.broadcast(live), names, "left_semi").drop(*names), codes, counter)


def zorder(df: DataFrame, codes: list[str], bits: int = 6, parts: int = 16, counter=None) -> DataFrame:
    """Ranges of Z codes, so that rows of a task are near each other, then as `sky`."""
    from ..functions.encode import zcode

    scaler = fit_scaler(df, codes)
    bits = min(bits, 62 // len(codes))
    z = zcode([grid_code(F.coalesce(scaler.scaled(i, F.col(c)), F.lit(0.0)), bits) for i, c in enumerate(codes)], bits)
    return sky(df.withColumn("_z", z).repartitionByRange(parts, "_z").drop("_z"), codes, counter)


def presort(df: DataFrame, codes: list[str], counter=None) -> DataFrame:
    """Best rows first in each partition, so that the kernel's window fills with strong rows."""
    scaler = fit_scaler(df, codes)
    score = sum((scaler.scaled(i, F.col(c)) for i, c in enumerate(codes)), F.lit(0.0))
    return sky(df.withColumn("_s", score).sortWithinPartitions(F.desc_nulls_last("_s")).drop("_s"), codes, counter)


def best_value(df: DataFrame, code: str) -> DataFrame:
    """One attribute: all rows with the largest value."""
    top = df.agg(F.max(code).alias("_top"))
    return df.join(F.broadcast(top), F.col(code) == F.col("_top")).drop("_top")


def two_attributes(df: DataFrame, codes: list[str], parts: int = 64) -> DataFrame:
    """Two attributes: by the first in ranges, and the best second value of all better first values.

    A range's best is carried as a small table of ranges, so no window spans the whole table.
    """
    a, b = codes
    cuts = [x for x in (df.agg(F.percentile_approx(a, [k / parts for k in range(1, parts)], 1000)).first()[0] or [])]
    slot = sum(((F.col(a) >= x).cast("int") for x in sorted(set(cuts))), F.lit(0))
    slotted = df.withColumn("_slot", slot)
    tops = slotted.groupBy("_slot").agg(F.max(b).alias("_top")).collect()  # at most `parts` rows
    above, best = {}, None
    for s, t in sorted(((r[0], r[1]) for r in tops), reverse=True):
        above[s] = best
        best = t if best is None or t > best else best
    carried = df.sparkSession.createDataFrame(list(above.items()), "_slot int, _above double")
    # a row stands if none with a larger a has b as large, and none with an equal a a larger b
    by_a = slotted.groupBy("_slot", a).agg(F.max(b).alias("_b"))
    before = by_a.withColumn("_best", F.max("_b").over(Window.partitionBy("_slot").orderBy(F.desc(a)).rowsBetween(Window.unboundedPreceding, -1)))
    joined = before.join(F.broadcast(carried), "_slot")
    better = F.greatest("_best", "_above")  # nulls are passed over: null where nothing has a larger first value
    good = joined.where(better.isNull() | (F.col("_b") > better))
    keep = good.select(F.col(a).alias("_ka"), F.col("_b").alias("_kb"))
    return df.join(keep, (F.col(a) == F.col("_ka")) & (F.col(b) == F.col("_kb"))).drop("_ka", "_kb")


def by_group(df: DataFrame, codes: list[str], keys: list[str], salt: int = 8, counter=None) -> DataFrame:
    """The skyline inside every key. Salted first, so that a key with most rows is thinned by several tasks.

    Rows come to a task ordered by key and flow through it; of an open key only its skyline so far is held.
    """
    thin = local_by_group(df, codes, keys, counter)
    if salt > 1:
        salted = thin.withColumn("_salt", F.pmod(F.xxhash64(*codes), F.lit(salt)))
        thin = _flow(salted, codes, [*keys, "_salt"], counter).drop("_salt")
    return _flow(thin, codes, keys, counter)


def _flow(df: DataFrame, codes: list[str], keys: list[str], counter=None) -> DataFrame:
    """Skylines of keys, after a shuffle by key and a sort inside the partitions."""
    ship_package(df.sparkSession)

    def rows(batches):
        import pandas as pd
        import pyarrow as pa

        held = None
        for b in batches:
            if not b.num_rows:
                continue
            both = b if held is None else pa.concat_batches([held, b])
            new = np.zeros(both.num_rows, bool)
            for k in keys:
                code = pd.factorize(both.column(k).to_pandas(), use_na_sentinel=False)[0]
                new[1:] |= code[1:] != code[:-1]
            starts = np.concatenate(([0], np.flatnonzero(new), [both.num_rows]))
            m, keep = _matrix(both, codes), np.zeros(both.num_rows, bool)
            for a, z in zip(starts[:-1], starts[1:]):
                good, checks = sky_mask(m[a:z])
                keep[a:z] = good
                if counter is not None:
                    counter.add(checks)
            last = int(starts[-2])
            yield both.slice(0, last).filter(pa.array(keep[:last]))
            held = both.slice(last).filter(pa.array(keep[last:]))
        if held is not None:
            yield held

    return df.repartition(*keys).sortWithinPartitions(*keys).mapInArrow(rows, df.schema)


def local_by_group(df: DataFrame, codes: list[str], keys: list[str], counter=None) -> DataFrame:
    """Rows not dominated by a row of the same key in the same Arrow batch: the partial step before any shuffle.

    A batch with few rows for each key passes as it is: there is little to thin.
    """
    ship_package(df.sparkSession)

    def rows(batches):
        import pandas as pd
        import pyarrow as pa

        for b in batches:
            if not b.num_rows:
                continue
            groups = pd.DataFrame({k: b.column(k).to_pandas() for k in keys}).groupby(keys, dropna=False, sort=False).indices
            if len(groups) * 8 > b.num_rows:
                yield b
                continue
            m, keep = _matrix(b, codes), np.zeros(b.num_rows, bool)
            for at in groups.values():
                good, checks = sky_mask(m[at])
                if counter is not None:
                    counter.add(checks)
                keep[at[good]] = True
            yield b.filter(pa.array(keep))

    return df.mapInArrow(rows, df.schema)


def skyline(df: DataFrame, prefs: list, algo: str = "auto", partition_by: list[str] | None = None, nulls: str = "drop", counter=None, **opts) -> DataFrame:
    """Rows of df that no row dominates; equal rows all stay. algo: auto, antijoin, local_global, presort, grid, zorder, seed, max, two."""
    prefs = [p if isinstance(p, Pref) else Pref(*([p] if isinstance(p, str) else p)) for p in prefs]
    data, codes = coded(df, prefs, nulls, "s")
    if partition_by:
        out = by_group(data, codes, partition_by, counter=counter)
    else:
        if algo == "auto":
            algo = "max" if len(codes) == 1 else "local_global"
        if algo == "seed":
            out = sky(without_beaten(data, codes, seed_points(data, codes, opts.get("k", 200)), counter), codes, counter)
        else:
            plan = {
                "antijoin": lambda: antijoin(data, codes, counter, **opts),
                "local_global": lambda: sky(data, codes, counter),
                "presort": lambda: presort(data, codes, counter),
                "grid": lambda: grid(data, codes, counter=counter, **opts),
                "zorder": lambda: zorder(data, codes, counter=counter, **opts),
                "max": lambda: best_value(data, codes[0]),
                "two": lambda: two_attributes(data, codes),
            }
            out = plan[algo]()
    return out.drop(*codes)


def dominators(rows: np.ndarray, points: np.ndarray, weight: np.ndarray, step: int = 256) -> np.ndarray:
    """For each row the sum of the weights of the points that dominate it."""
    out = np.zeros(len(rows), np.int64)
    for a in range(0, len(rows), step):
        x = rows[a : a + step, None]
        for b in range(0, len(points), 4096):
            y = points[None, b : b + 4096]
            out[a : a + step] += ((y >= x).all(axis=2) & (y > x).any(axis=2)) @ weight[b : b + 4096]
    return out


def skyband(df: DataFrame, prefs: list, k: int, nulls: str = "drop", max_points: int = MAX_POINTS) -> DataFrame:
    """Rows that fewer than k rows dominate. A row beaten by k rows of its partition is out before any merge.

    What stays is counted against the partial bands alone: a dominator left out has itself k dominators
    that were kept or again so replaced, all of which dominate the row. The bands' vectors go to every task with
    the number of their rows, in blocks of max_points; rows that have met k dominators meet no further block.
    """
    prefs = [p if isinstance(p, Pref) else Pref(*([p] if isinstance(p, str) else p)) for p in prefs]
    data, codes = coded(df, prefs, nulls, "s")
    ship_package(df.sparkSession)

    def local(batches):
        import pyarrow as pa

        held = None
        for b in batches:
            both = b if held is None else pa.concat_batches([held, b])
            m = _matrix(both, codes)
            held = both.filter(pa.array(dominators(m, m, np.ones(len(m), np.int64)) < k))
        if held is not None:
            yield held

    band = cut(data.mapInArrow(local, data.schema), "skyband")
    points = cut(band.groupBy(*codes).agg(F.count("*").alias("_n")), "skyband-points")
    blocks = max(1, -(-points.count() // max_points))
    counted = points.select(*codes, F.lit(0).cast("long").alias("_above"))
    for i in range(blocks):
        part = points.where(F.pmod(F.xxhash64(*codes), F.lit(blocks)) == i).toArrow()
        sent = df.sparkSession.sparkContext.broadcast((np.stack([part.column(c).to_numpy().astype(float) for c in codes], axis=1), part.column("_n").to_numpy()))

        def count(batches, sent=sent):
            import pyarrow as pa

            for b in batches:
                above = b.column("_above").to_numpy() + dominators(_matrix(b, codes), *sent.value)
                yield pa.RecordBatch.from_arrays([*b.columns[:-1], pa.array(above)], names=b.schema.names).filter(pa.array(above < k))

        counted = counted.mapInArrow(count, counted.schema)
        if i % 4 == 3:
            counted = cut(counted, "skyband-blocks")
    return band.join(counted.select(*codes), codes, "left_semi").drop(*codes)
