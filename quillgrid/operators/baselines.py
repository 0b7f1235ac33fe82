"""What the adaptive layout is compared with: full scans, static tilings, and kNN in several rounds."""

from __future__ import annotations

from pyspark.sql import DataFrame

from quillgrid.functions.space import Space, distance2, in_rect
from quillgrid.operators import knn as near
from quillgrid.operators.adapt import Config
from quillgrid.operators.tree import uniform_grid
from quillgrid.plans.engine import AdaptiveLayout

__all__ = ["full_scan_knn", "full_scan_range", "iterative_knn", "static_grid", "static_kd", "uniform_grid"]


def full_scan_range(points: DataFrame, xlo: float, xhi: float, ylo: float, yhi: float) -> DataFrame:
    """No layout: a filter over all points."""
    return points.where(in_rect(xlo, xhi, ylo, yhi))


def full_scan_knn(points: DataFrame, space: Space, qx: float, qy: float, k: int) -> DataFrame:
    return points.withColumn("d2", distance2(qx, qy, space)).where("d2 IS NOT NULL").orderBy("d2", "pid").limit(max(0, k))


def static_grid(points: DataFrame, space: Space, path: str, n_parts: int) -> AdaptiveLayout:
    """Equal bands of cells, never split."""
    return AdaptiveLayout.init(points, space, path, Config(adapt=False), uniform_grid(space, n_parts))


def static_kd(points: DataFrame, space: Space, path: str, min_count: float) -> AdaptiveLayout:
    """The balanced tree of the beginning, appended to in place, never split."""
    return AdaptiveLayout.init(points, space, path, Config(min_count=min_count, adapt=False))


def iterative_knn(layout: AdaptiveLayout, qx: float, qy: float, k: int) -> tuple[DataFrame, int]:
    """Answer and rounds: read the query's own leaf, then, while the circle of its k-th distance isn't covered, more leaves.

    Under k points, the leaves around are added; else those within the k-th distance. Each round is a job.
    """
    space, tiling = layout.space, layout.live
    from quillgrid.functions.space import Rect

    row, col = space.row_of(qy), space.col_of(qx)
    box = Rect(row, row, col, col)
    leaves, rounds = set(tiling.overlapping(box)), 0
    while True:
        rounds += 1
        answer = layout._read(sorted(leaves)).withColumn("d2", distance2(qx, qy, space)).where("d2 IS NOT NULL").orderBy("d2", "pid").limit(max(0, k))
        found = answer.select("d2").collect()  # k rows
        everything = len(leaves) == len(tiling.leaves)
        if everything or k < 1:
            return answer, rounds
        if len(found) >= k:
            radius = max(r["d2"] for r in found) ** 0.5 * (1 + 1e-12)
            if near.reaches(space, [tiling.leaves[i] for i in leaves], qx, qy, radius):
                return answer, rounds
            dx, dy = radius * (space.x1 - space.x0), radius * (space.y1 - space.y0)
            more = tiling.overlapping(Rect(space.row_of(qy - dy), space.row_of(qy + dy), space.col_of(qx - dx), space.col_of(qx + dx)))
        else:
            own = [tiling.leaves[i] for i in leaves]
            around = Rect(max(0, min(r.r0 for r in own) - 1), min(space.rows - 1, max(r.r1 for r in own) + 1), max(0, min(r.c0 for r in own) - 1), min(space.cols - 1, max(r.c1 for r in own) + 1))
            more = tiling.overlapping(around)
        leaves |= set(more)
