"""How many logged queries overlap a rectangle, by look-ups; and their fading with time."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from quillgrid.functions.space import Rect


class OverlapGrid:
    """Four counters for each cell: queries that cover it, that begin in its column, in its row, and in it.

    A query overlaps a rectangle in exactly one of four ways: it covers the rectangle's first cell,
    begins in a later column of its first row, in a later row of its first column, or in a later
    row and column. Queries are logged as differences (at most nine writes); every ``buffer`` queries
    they are written down, and summed when next asked for; those since then are compared one by one.
    """

    def __init__(self, rows: int, cols: int, buffer: int = 256):
        self.shape, self.buffer = (rows, cols), buffer
        self.d = [np.zeros((rows + 1, cols + 1)) for _ in range(4)]
        self.recent: list[tuple[Rect, float]] = []
        self.known: dict[tuple[int, int, int, int], float] = {}
        self.stale = False
        self.c1, self.p2, self.p3, self.p4 = (np.zeros((rows + i, cols + j)) for i, j in ((0, 0), (0, 1), (1, 0), (1, 1)))  # zeros take no memory until they are written

    def _sum(self) -> None:
        self.stale = False
        d1, d2, d3, d4 = (d[:-1, :-1] for d in self.d)
        n, m = self.shape
        self.c1 = d1.cumsum(0).cumsum(1)
        self.p2, self.p3, self.p4 = np.zeros((n, m + 1)), np.zeros((n + 1, m)), np.zeros((n + 1, m + 1))
        d2.cumsum(0).cumsum(1, out=self.p2[:, 1:])
        d3.cumsum(1).cumsum(0, out=self.p3[1:])
        d4.cumsum(0).cumsum(1, out=self.p4[1:, 1:])

    def weights(self) -> dict[tuple[int, int, int, int], float]:
        """Logged rectangles with their weights: what is flushed to disk."""
        return self.known

    def scale(self, factor: float) -> None:
        """Counters are linear in the queries' weights."""
        for d in self.d:
            d *= factor
        self.known = {k: w * factor for k, w in self.known.items() if w * factor > 1e-6}  # faded ones are not kept for the disk

    def take(self, other: OverlapGrid) -> None:
        for d, e in zip(self.d, other.d, strict=True):
            d += e
        for k, w in other.known.items():
            self.known[k] = self.known.get(k, 0.0) + w

    def _write(self, q: Rect, w: float) -> None:
        key = (q.r0, q.r1, q.c0, q.c1)
        self.known[key] = self.known.get(key, 0.0) + w
        d1, d2, d3, d4 = self.d
        for r, c, s in ((q.r0, q.c0, w), (q.r1 + 1, q.c0, -w), (q.r0, q.c1 + 1, -w), (q.r1 + 1, q.c1 + 1, w)):
            d1[r, c] += s
        d2[q.r0, q.c0] += w
        d2[q.r1 + 1, q.c0] -= w
        d3[q.r0, q.c0] += w
        d3[q.r0, q.c1 + 1] -= w
        d4[q.r0, q.c0] += w

    def add(self, q: Rect, w: float = 1.0) -> None:
        self.recent.append((q, w))
        if len(self.recent) >= self.buffer:
            self._record()

    def _record(self) -> None:
        for q, w in self.recent:
            self._write(q, w)
            self.stale = True
        self.recent = []

    def settle(self) -> None:
        self._record()
        if self.stale:
            self._sum()

    def clear(self) -> None:
        """Forget all queries."""
        self.known, self.recent, self.stale = {}, [], False
        for a in (*self.d, self.c1, self.p2, self.p3, self.p4):
            a.fill(0.0)

    def count(self, r: Rect) -> float:
        """Weight of the queries that overlap r."""
        if self.stale:
            self._sum()
        old = self.c1[r.r0, r.c0]
        old += self.p2[r.r0, r.c1 + 1] - self.p2[r.r0, r.c0 + 1]
        old += self.p3[r.r1 + 1, r.c0] - self.p3[r.r0 + 1, r.c0]
        p = self.p4
        old += p[r.r1 + 1, r.c1 + 1] - p[r.r0 + 1, r.c1 + 1] - p[r.r1 + 1, r.c0 + 1] + p[r.r0 + 1, r.c0 + 1]
        return float(old) + sum(w for q, w in self.recent if q.overlaps(r))

    def counters(self) -> list[np.ndarray]:
        """The four counters by cell."""
        self.settle()
        _, d2, d3, d4 = (d[:-1, :-1] for d in self.d)
        return [self.c1, d2.cumsum(0), d3.cumsum(1), d4.copy()]


class FadingOverlap:
    """Counters of this cycle's queries and of older ones; at a cycle's end the older ones are divided by c.

    ``order``: with ``decay_then_add`` a query keeps weight 1 for its first cycle as an old one.
    """

    def __init__(self, rows: int, cols: int, c: float = 2.0, order: str = "decay_then_add"):
        if c <= 1 and c != 1:
            raise ValueError("the constant must be at least 1 (1: no fading)")
        self.new, self.old, self.c, self.order = OverlapGrid(rows, cols), OverlapGrid(rows, cols), c, order

    def add(self, q: Rect, w: float = 1.0) -> None:
        self.new.add(q, w)

    def count(self, r: Rect) -> float:
        return self.new.count(r) + self.old.count(r)

    def tick(self) -> None:
        self.new._record()
        self.old._record()
        if self.order == "decay_then_add":
            self.old.scale(1 / self.c)
            self.old.take(self.new)
        else:
            self.old.take(self.new)
            self.old.scale(1 / self.c)
        self.new.clear()
        self.old._sum()


def weight(age: int, c: float, order: str = "decay_then_add") -> float:
    """The closed form: weight of a query after age cycle ends."""
    return c ** -max(age - 1, 0) if order == "decay_then_add" else c**-age


def counters_df(queries: DataFrame) -> DataFrame:
    """row, col, c1..c4 of queries (r0, r1, c0, c1) in SQL terms: each cell of each query once."""
    cells = queries.select("r0", "c0", F.explode(F.sequence("r0", "r1")).alias("row"), "c1").select("r0", "c0", "row", F.explode(F.sequence("c0", "c1")).alias("col"))
    first_col, first_row = F.col("col") == F.col("c0"), F.col("row") == F.col("r0")
    one = lambda cond: F.sum(F.when(cond, 1).otherwise(0)).cast("long")
    return cells.groupBy("row", "col").agg(one(F.lit(True)).alias("c1"), one(first_col).alias("c2"), one(first_row).alias("c3"), one(first_col & first_row).alias("c4"))


def count_scan(queries: DataFrame, rects: DataFrame) -> DataFrame:
    """rid, o for rects (rid, r0, r1, c0, c1): the plain scan of the log (qr0, qr1, qc0, qc1), both of bounded number."""
    met = (F.col("r0") <= F.col("qr1")) & (F.col("qr0") <= F.col("r1")) & (F.col("c0") <= F.col("qc1")) & (F.col("qc0") <= F.col("c1"))
    return rects.join(F.broadcast(queries), met, "left").groupBy("rid").agg(F.count("qr0").alias("o"))
