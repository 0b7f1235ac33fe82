"""Query workloads over dense areas: deterministic integers, no generator state."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from quillgrid.functions.space import Rect, Space

_PRIME = 2147483647


def blocks(counts: DataFrame, side: int) -> DataFrame:
    """brow, bcol, n: counts of blocks of side by side cells."""
    return counts.where("row >= 0").groupBy(F.floor(F.col("row") / side).cast("int").alias("brow"), F.floor(F.col("col") / side).cast("int").alias("bcol")).agg(F.sum("n").alias("n"))


def hotspots(counts: DataFrame, k: int = 5, side: int = 50) -> list[tuple[int, int, int]]:
    """(row, col, n) of the k densest blocks' centre cells, none beside another; greedy over the 25 k densest blocks, 9 of which one can exclude."""
    out: list[tuple[int, int, int]] = []
    for r in blocks(counts, side).orderBy(F.desc("n"), "brow", "bcol").limit(25 * k).collect():
        if all(max(abs(r["brow"] - a), abs(r["bcol"] - b)) > 1 for a, b, _ in out) and len(out) < k:
            out.append((r["brow"], r["bcol"], r["n"]))
    return [(a * side + side // 2, b * side + side // 2, n) for a, b, n in out]


def jitter(i: int, axis: int, seed: int, spread: int) -> int:
    """A repeatable offset from -spread to spread, denser in the middle."""
    h = (48271 * (i * 2 + axis + 1) + 69621 * (seed + 1)) % _PRIME
    a, b = h * 16807 % _PRIME % (spread + 1), h * 40692 % _PRIME % (spread + 1)
    return a + b - spread


def around(space: Space, row: int, col: int, side: int, i: int, seed: int, spread: int = 12) -> Rect:
    """A square of cells near a centre, within the space."""
    r = min(max(0, row + jitter(i, 0, seed, spread) - side // 2), space.rows - side)
    c = min(max(0, col + jitter(i, 1, seed, spread) - side // 2), space.cols - side)
    return Rect(r, r + side - 1, c, c + side - 1)


def serial(space: Space, spots: list[tuple[int, int, int]], n: int, side: int, seed: int = 0) -> list[Rect]:
    """n queries at the first spot, then n at the next one, and so on."""
    return [around(space, s[0], s[1], side, j * n + i, seed) for j, s in enumerate(spots) for i in range(n)]


def interleaved(space: Space, spots: list[tuple[int, int, int]], n: int, side: int, seed: int = 0) -> list[Rect]:
    """n queries at each spot, in turn."""
    return [around(space, s[0], s[1], side, i * len(spots) + j, seed) for i in range(n) for j, s in enumerate(spots)]


def gradual(space: Space, first: tuple[int, int, int], second: tuple[int, int, int], only: int, both: int, side: int, seed: int = 0) -> list[Rect]:
    """only queries at the first spot, both at the two in turn, only at the second."""
    where = [first] * only + [(first, second)[i % 2] for i in range(both)] + [second] * only
    return [around(space, s[0], s[1], side, i, seed) for i, s in enumerate(where)]


def batches(queries: list[Rect], size: int = 20) -> list[list[Rect]]:
    return [queries[i : i + size] for i in range(0, len(queries), size)]
