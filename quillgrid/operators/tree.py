"""Tilings of the space by leaves: balanced k-d trees, and the alternatives."""

from __future__ import annotations

import math
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame, SparkSession

from quillgrid.functions.space import Rect, Space
from quillgrid.operators.grid import PrefixGrid
from quillgrid.operators.split import Split, median_split

#: Leaf of the points outside the space; every query reads it.
OVERFLOW = 0


@dataclass
class Tiling:
    """Leaves by id (from 1). Look-ups descend splits where there are any; tilings without are searched by comparison."""

    leaves: dict[int, Rect]
    splits: dict[int, tuple[str, int, int, int]] = field(default_factory=dict)
    root: int = 1
    next_id: int = 0

    def __post_init__(self) -> None:
        self.next_id = self.next_id or max([*self.leaves, *self.splits, 0]) + 1

    def overlapping(self, rect: Rect | None) -> list[int]:
        """Leaves that a rectangle of cells touches."""
        if rect is None:
            return []
        if not self.splits:
            return [i for i, r in self.leaves.items() if r.overlaps(rect)]
        out, todo = [], [self.root]
        while todo:
            node = todo.pop()
            if node in self.leaves:
                out.append(node)
                continue
            axis, line, a, b = self.splits[node]
            lo, hi = (rect.r0, rect.r1) if axis == "row" else (rect.c0, rect.c1)
            if lo < line:
                todo.append(a)
            if hi >= line:
                todo.append(b)
        return out

    def split(self, leaf: int, s: Split) -> tuple[int, int]:
        """Replace a leaf by its two halves; their ids."""
        a, b = self.next_id, self.next_id + 1
        self.next_id += 2
        self.leaves[a], self.leaves[b] = self.leaves.pop(leaf).cut(s.axis, s.line)
        self.splits[leaf] = (s.axis, s.line, a, b)
        return a, b

    def merge(self, parent: int) -> int:
        """Undo a split of two leaves: the parent is a leaf again."""
        axis, line, a, b = self.splits.pop(parent)
        x, y = self.leaves.pop(a), self.leaves.pop(b)
        self.leaves[parent] = Rect(x.r0, y.r1, x.c0, y.c1)
        return parent

    def to_dict(self) -> dict:
        return {"leaves": {str(i): [r.r0, r.r1, r.c0, r.c1] for i, r in self.leaves.items()}, "splits": {str(i): list(s) for i, s in self.splits.items()}, "root": self.root, "next_id": self.next_id}

    @classmethod
    def from_dict(cls, d: dict) -> Tiling:
        return cls({int(i): Rect(*r) for i, r in d["leaves"].items()}, {int(i): tuple(s) for i, s in d["splits"].items()}, d["root"], d["next_id"])

    def copy(self) -> Tiling:
        return Tiling.from_dict(self.to_dict())

    def to_df(self, spark: SparkSession, prefix: PrefixGrid) -> DataFrame:
        rows = [(i, r.r0, r.r1, r.c0, r.c1, prefix.count(r)) for i, r in sorted(self.leaves.items())]
        return spark.createDataFrame(rows, "leaf_id int, r0 int, r1 int, c0 int, c1 int, n_points long")


def big_enough(n: int, min_count: float, inclusive: bool = False) -> bool:
    return n >= min_count if inclusive else n > min_count


def build_kd(prefix: PrefixGrid, space: Space, min_count: float, inclusive: bool = False, depth: int = 64) -> Tiling:
    """Halve leaves evenly until a half would fall under min_count. No Spark job."""
    tiling = Tiling({1: space.whole})
    todo = [(1, 0)]
    while todo:
        leaf, level = todo.pop(0)
        s = median_split(prefix, tiling.leaves[leaf]) if level < depth else None
        if s and big_enough(s.n1, min_count, inclusive) and big_enough(s.n2, min_count, inclusive):
            todo += [(half, level + 1) for half in tiling.split(leaf, s)]
    return tiling


def build_quad(prefix: PrefixGrid, space: Space, min_count: float) -> Tiling:
    """Quadtree: a leaf is cut at its middle row and column into four while each quarter that has points stays over min_count."""
    leaves, todo, done = {}, [space.whole], []
    while todo:
        r = todo.pop(0)
        quarters = [r]
        for axis, lo, hi in (("row", r.r0, r.r1), ("col", r.c0, r.c1)):
            if hi > lo:
                quarters = [half for q in quarters for half in q.cut(axis, (lo + hi + 1) // 2)]
        if len(quarters) == 4 and all(big_enough(prefix.count(q), min_count) for q in quarters):
            todo += quarters
        else:
            done.append(r)
    leaves = dict(enumerate(done, 1))
    return Tiling(leaves)


def build_str(prefix: PrefixGrid, space: Space, n_parts: int) -> Tiling:
    """Packing as for R-trees: vertical slabs of equal counts, each cut into tiles of equal counts."""
    slabs = max(1, math.isqrt(n_parts))
    tiles = max(1, -(-n_parts // slabs))

    def cuts(counts: np.ndarray, k: int) -> list[int]:
        upto = np.cumsum(counts)
        inner = [int(np.searchsorted(upto, upto[-1] * i / k)) + 1 for i in range(1, k)]
        return sorted({0, len(counts), *(c for c in inner if 0 < c < len(counts))})

    counts, out = prefix.counts, []
    xs = cuts(counts.sum(0), slabs)
    for a, b in zip(xs, xs[1:], strict=False):
        ys = cuts(counts[:, a:b].sum(1), tiles)
        out += [Rect(c, d - 1, a, b - 1) for c, d in zip(ys, ys[1:], strict=False)]
    return Tiling(dict(enumerate(out, 1)))


def uniform_grid(space: Space, n_parts: int) -> Tiling:
    """The static baseline: equal bands of cells, about n_parts of them."""
    r = max(1, math.isqrt(n_parts))
    c = -(-n_parts // r)
    rows = [space.rows * i // r for i in range(r + 1)]
    cols = [space.cols * i // c for i in range(c + 1)]
    rects = [Rect(rows[i], rows[i + 1] - 1, cols[j], cols[j + 1] - 1) for i in range(r) for j in range(c) if rows[i] < rows[i + 1] and cols[j] < cols[j + 1]]
    return Tiling(dict(enumerate(rects, 1)))
