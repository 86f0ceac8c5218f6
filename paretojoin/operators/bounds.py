"""What found results say about regions not yet joined.

A found row (a, b) gives a bound: the smallest scaled attribute of a. Regions of b's side whose upper corner
b beats are settled for all rows of the other side whose largest scaled attribute is below the bound.
"""

from __future__ import annotations

import sys
from collections import deque
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.encode import Side, corners_of, region_test

OPEN, PARTLY, SETTLED = "open", "partly", "settled"


@dataclass
class Node:
    state: str = OPEN
    bound: float | None = None


class BoundTrie:
    """Binary trie over region prefixes; each node is open, partly settled, or settled up to a bound.

    Decided where the printed description is loose: a settled leaf is split only for a larger bound
    (split_guard), and the bound that holds for a code is the largest on its path.
    """

    def __init__(self, d: int, bits: int, max_depth: int, split_guard: bool = True):
        self.d, self.bits, self.max_depth, self.split_guard = d, bits, min(max_depth, d * bits), split_guard
        self.nodes: dict[tuple[int, int], Node] = {(1, 0): Node(), (1, 1): Node()}
        self.checks = 0

    def _children(self, key: tuple[int, int]) -> list[tuple[int, int]]:
        depth, prefix = key
        return [c for c in ((depth + 1, 2 * prefix), (depth + 1, 2 * prefix + 1)) if c in self.nodes]

    def _split(self, key: tuple[int, int], state: str, bound: float | None) -> None:
        for k in (0, 1):
            self.nodes[key[0] + 1, 2 * key[1] + k] = Node(state, bound)

    def mark(self, point: list, bound: float) -> None:
        """Takes in one result: its cell on this side and its bound."""
        queue = deque([(1, 0), (1, 1)])
        while queue:
            key = queue.popleft()
            node = self.nodes[key]
            self.checks += 1
            outcome = region_test(point, *corners_of(key[1], key[0], self.d, self.bits))
            if outcome == "whole":
                if node.state != SETTLED or bound > node.bound:
                    node.state, node.bound = SETTLED, bound
            elif outcome == "maybe":
                if not self._children(key):
                    if key[0] == self.max_depth:
                        continue
                    if node.state == SETTLED:
                        if self.split_guard and bound <= node.bound:
                            continue
                        self._split(key, SETTLED, node.bound)
                    else:
                        node.state = PARTLY
                        self._split(key, OPEN, None)
                queue.extend(self._children(key))

    def live(self, m: float, minimal: bool = True) -> list[tuple[int, int]]:
        """(depth, prefix) of disjoint regions to be joined with rows whose largest attribute is m.

        minimal: exactly the codes with no bound of m or more; else settled nodes below m are taken whole.
        """
        out: list[tuple[int, int]] = []

        def walk(key: tuple[int, int], above: float | None) -> None:
            node = self.nodes[key]
            own = node.bound if node.state == SETTLED else None
            best = own if above is None else above if own is None else max(own, above)
            if best is not None and best >= m:
                return
            children = self._children(key)
            if not children or (not minimal and node.state == SETTLED):
                out.append(key)
            for c in children if minimal or node.state != SETTLED else []:
                walk(c, best)

        for root in ((1, 0), (1, 1)):
            walk(root, None)
        return out

    def bound_at(self, z: int) -> float | None:
        """The bound that holds for a code."""
        best = None
        for depth in range(1, self.max_depth + 1):
            node = self.nodes.get((depth, z >> (self.d * self.bits - depth)))
            if node is None:
                break
            if node.state == SETTLED and (best is None or node.bound > best):
                best = node.bound
        return best

    def leaf_bounds(self, depth: int) -> Iterator[tuple[int, float | None]]:
        for prefix in range(1 << depth):
            yield prefix, self.bound_at(prefix << (self.d * self.bits - depth))

    def size(self) -> tuple[int, int]:
        """(nodes, bytes)."""
        return len(self.nodes), sys.getsizeof(self.nodes) + sum(sys.getsizeof(k) + sys.getsizeof(n) + sys.getsizeof(n.__dict__) for k, n in self.nodes.items())


@dataclass
class Marks:
    """Found rows as arrays: codes and scaled values of both parts."""

    left: np.ndarray
    right: np.ndarray
    left_scaled: np.ndarray
    right_scaled: np.ndarray

    @staticmethod
    def empty(dl: int, dr: int) -> Marks:
        return Marks(*(np.zeros((0, d)) for d in (dl, dr, dl, dr)))

    def plus(self, other: Marks) -> Marks:
        return Marks(*(np.concatenate(p) for p in zip(self.__dict__.values(), other.__dict__.values(), strict=True)))

    def __len__(self) -> int:
        return len(self.left)

    def side(self, tag: str) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(codes, scaled values, bound) for regions of one side."""
        return (self.right, self.right_scaled, self.left_scaled.min(axis=1)) if tag == "r" else (self.left, self.left_scaled, self.right_scaled.min(axis=1))


def mark_columns(left: Side, right: Side) -> list[str]:
    """What a mark is made of: codes and scaled values of both parts."""
    return [*left.raw, *right.raw, *[f"_ln{i}" for i in range(left.d)], *[f"_rn{i}" for i in range(right.d)]]


def marks_of(rows: np.ndarray, left: Side, right: Side, most: int) -> Marks:
    """At most `most` found rows (as mark_columns) with large bounds; any joined rows are sound marks, so the cut costs pruning, not rows."""
    cuts = np.cumsum([left.d, right.d, left.d])
    low = np.stack([part.min(axis=1) for part in np.split(rows, cuts, axis=1)[2:]], axis=1) if len(rows) else np.zeros((0, 2))
    half = max(1, most // 2)
    best = [np.argsort(-x, kind="stable")[:half] for x in (low.min(axis=1), low.max(axis=1))] if len(rows) else [np.zeros(0, np.int64)] * 2
    return Marks(*np.split(np.unique(rows[np.union1d(*best)], axis=0), cuts, axis=1))


def collect_marks(found: DataFrame, left: Side, right: Side, most: int) -> Marks:
    """marks_of for a table of any size: the best rows by either order come to the driver."""
    half = max(1, most // 2)
    own = found.select(*mark_columns(left, right), F.col("_l_min"), F.col("_r_min"))
    rows = [r for order in (F.least, F.greatest) for r in own.orderBy(F.desc(order("_l_min", "_r_min"))).limit(half).collect()]
    width = len(mark_columns(left, right))
    return marks_of(np.array([tuple(r)[:width] for r in rows], float).reshape(-1, width), left, right, most)


def reduce_marks(points: np.ndarray, bounds: np.ndarray, most: int) -> np.ndarray:
    """Places of marks that no other beats in (point, bound), the largest bounds first."""
    from .skyline import sky_mask

    keep = np.flatnonzero(sky_mask(np.column_stack((points, bounds)))[0])
    return keep[np.argsort(-bounds[keep], kind="stable")][:most]


@dataclass
class Regions:
    """Occupied regions of a side: prefix, rows, tight raw upper corner, largest layer value."""

    prefix: np.ndarray
    rows: np.ndarray
    top: np.ndarray
    layer: np.ndarray


def region_stats(side: Side, *more: str) -> DataFrame:
    """One row for each occupied region (and value of the columns named); at most 2^depth times those."""
    return side.df.groupBy(F.col(side.col("region")).alias("region"), *more).agg(F.count("*").alias("n"), F.max(side.col("max")).alias("layer"), F.min(side.col("max")).alias("bottom"), *[F.max(c).alias(f"top{i}") for i, c in enumerate(side.raw)])


def regions_of(rows: list, d: int) -> Regions:
    """Rows of region_stats, of one layer or of several, as arrays by region."""
    found: dict[int, list] = {}
    for r in rows:
        top = [r[f"top{i}"] for i in range(d)]
        old = found.get(r["region"])
        found[r["region"]] = [r["n"], top, r["layer"]] if old is None else [old[0] + r["n"], [max(a, b) for a, b in zip(old[1], top)], max(old[2], r["layer"])]
    at = sorted(found)
    return Regions(np.array(at, np.int64), np.array([found[k][0] for k in at], np.int64), np.array([found[k][1] for k in at], float).reshape(-1, d), np.array([found[k][2] for k in at], float))


def collect_regions(side: Side) -> Regions:
    return regions_of(region_stats(side).collect(), side.d)


def flat_bounds(regions: Regions, side: Side, marks: Marks, corner: str = "tight", lossless: bool = False) -> tuple[np.ndarray, int]:
    """(largest bound of each region, -inf where none; comparisons made).

    tight: the mark's raw codes reach the region's largest raw codes. grid: its cell lies above the
    region's upper corner, in every attribute unless the cells are lossless.
    """
    raw, scaled, bound = marks.side(side.tag)
    out = np.full(len(regions.prefix), -np.inf)
    if not len(raw) or not len(out):
        return out, 0
    if corner == "tight":
        point, top = raw, regions.top
        hit = (point[None] >= top[:, None]).all(axis=2)
    else:
        point = np.clip(np.floor(scaled * (1 << side.bits)), 0, (1 << side.bits) - 1)
        top = np.array([corners_of(int(p), side.depth, side.d, side.bits)[1] for p in regions.prefix], float)
        over = point[None] >= top[:, None] if lossless else point[None] > top[:, None]
        hit = over.all(axis=2) & (point[None] > top[:, None]).any(axis=2)
    return np.where(hit, bound[None], -np.inf).max(axis=1), hit.size


def bound_table(stats: DataFrame, marks: DataFrame, d: int) -> DataFrame:
    """flat_bounds as a plan: regions (region, top0..) with marks (p0.., bound); both tables are small."""
    hit = F.lit(True)
    for i in range(d):
        hit = hit & (F.col(f"p{i}") >= F.col(f"top{i}"))
    return stats.join(F.broadcast(marks), hit, "left").groupBy("region").agg(F.max("bound").alias("bound"))


def live_regions(regions: Regions, bounds: np.ndarray, m: float) -> list[int]:
    """Regions still to be joined with rows whose largest scaled attribute is m: bounds prune strictly, so lossy scales are safe."""
    return regions.prefix[~(bounds > m)].tolist()
