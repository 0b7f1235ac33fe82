"""Searching split lines of rectangles by look-ups."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from quillgrid.functions.space import Rect, Space, with_cell
from quillgrid.operators.grid import PrefixGrid

AXES = ("row", "col")


@dataclass(frozen=True)
class Split:
    """The second half begins at line; n1 and n2 are points, o1 and o2 overlapping queries of the halves."""

    axis: str
    line: int
    n1: int
    n2: int
    o1: float = 0.0
    o2: float = 0.0


def _least(lo: int, hi: int, holds: Callable[[int], bool]) -> int:
    """The least line in lo..hi for which a monotone test holds; hi + 1 if none."""
    while lo <= hi:
        mid = (lo + hi) // 2
        if holds(mid):
            hi = mid - 1
        else:
            lo = mid + 1
    return lo


def lines(rect: Rect, axis: str) -> range:
    return range(rect.r0 + 1, rect.r1 + 1) if axis == "row" else range(rect.c0 + 1, rect.c1 + 1)


def median_split(prefix: PrefixGrid, rect: Rect) -> Split | None:
    """The line that halves a rectangle's points most evenly, by binary searches; ties go to rows, then to the lower line. None for one cell."""
    total, best = prefix.count(rect), None
    for axis in AXES:
        span = lines(rect, axis)
        if not span:
            continue
        first = lambda line, a=axis: prefix.count(rect.cut(a, line)[0])
        over = _least(span[0], span[-1], lambda line: 2 * first(line) >= total)
        tried = [over] if over <= span[-1] else []
        if over > span[0]:
            under = first(over - 1)
            tried.append(_least(span[0], span[-1], lambda line, u=under: first(line) >= u))
        for line in sorted(tried):
            n1 = first(line)
            found = Split(axis, line, n1, total - n1)
            if best is None or abs(found.n1 - found.n2) < abs(best.n1 - best.n2):
                best = found
        if best and best.n1 == best.n2:
            break
    return best


def median_split_scan(points: DataFrame, space: Space, rect: Rect) -> Split | None:
    """The ablation without pre-aggregation: each probe is a job over the points."""
    cells = with_cell(points, space)

    class Scanned:
        def count(self, r: Rect) -> int:
            return cells.where(F.col("row").between(r.r0, r.r1) & F.col("col").between(r.c0, r.c1)).count()

    return median_split(Scanned(), rect)  # type: ignore[arg-type]


def best_split(prefix: PrefixGrid, overlap, rect: Rect, policy: str = "balance_probe") -> tuple[float, Split] | None:
    """The line of largest drop of the cost, and the drop.

    ``balance_probe`` searches each axis for the line that evens the halves' costs and keeps the
    best drop on its way; ``balance_final`` keeps only the last probe; ``exhaustive`` tries all;
    ``median`` takes the line that halves the points, whatever the workload.
    """
    total, queries = prefix.count(rect), overlap.count(rect)
    best: tuple[float, Split] | None = None

    def probe(axis: str, line: int) -> tuple[float, Split, float, float]:
        a, b = rect.cut(axis, line)
        n1, o1, o2 = prefix.count(a), overlap.count(a), overlap.count(b)
        c1, c2 = o1 * n1, o2 * (total - n1)
        return queries * total - c1 - c2, Split(axis, line, n1, total - n1, o1, o2), c1, c2

    if policy == "median":
        half = median_split(prefix, rect)
        return probe(half.axis, half.line)[:2] if half else None
    for axis in AXES:
        span = lines(rect, axis)
        if not span:
            continue
        if policy == "exhaustive":
            seen = [probe(axis, line)[:2] for line in span]
        else:
            lo, hi, seen = span[0], span[-1], []
            while lo <= hi:
                mid = (lo + hi) // 2
                drop, split, c1, c2 = probe(axis, mid)
                seen.append((drop, split))
                if c1 == c2:
                    break
                lo, hi = (lo, mid - 1) if c1 > c2 else (mid + 1, hi)
            if policy == "balance_final":
                seen = seen[-1:]
        for drop, split in seen:
            if best is None or drop > best[0]:
                best = (drop, split)
    return best
