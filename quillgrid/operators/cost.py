"""The cost model: points read by the workload, what a split saves, and what it costs."""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def min_count(block_bytes: float, total_bytes: float, n_points: int) -> float:
    """Points that fill one storage block."""
    return block_bytes / (total_bytes / n_points) if n_points and total_bytes else block_bytes


def layout_cost(leaves: Iterable[tuple[float, int]]) -> float:
    """Over (queries, points) of all leaves: the points that the workload reads."""
    return sum(o * n for o, n in leaves)


def drop(o: float, n: int, o1: float, n1: int, o2: float, n2: int) -> float:
    """What splitting a leaf saves."""
    return o * n - o1 * n1 - o2 * n2


def rewrite(n: int) -> int:
    """What splitting costs: each point is read and written once."""
    return 2 * n


def admit(saved: float, n1: int, n2: int, least: float, inclusive: bool = False) -> bool:
    """Is a split worth it, and are both halves big enough?"""
    return saved > rewrite(n1 + n2) and (min(n1, n2) >= least if inclusive else min(n1, n2) > least)


def layout_cost_df(leaves: DataFrame, queries: DataFrame) -> DataFrame:
    """cost (long) of leaves (leaf_id, r0, r1, c0, c1, n_points) for queries (qr0, qr1, qc0, qc1), both of bounded number: an overlap join, then one sum."""
    hit = leaves.join(F.broadcast(queries), (F.col("r0") <= F.col("qr1")) & (F.col("qr0") <= F.col("r1")) & (F.col("c0") <= F.col("qc1")) & (F.col("qc0") <= F.col("c1")))
    return hit.agg(F.coalesce(F.sum("n_points"), F.lit(0)).cast("long").alias("cost"))
