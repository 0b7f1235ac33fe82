"""The least rectangle of cells that holds a query's k nearest points, from counts alone."""

from __future__ import annotations

import numpy as np

from quillgrid.functions.space import Rect, Space, maxdist
from quillgrid.operators.grid import PrefixGrid


def region(prefix: PrefixGrid, space: Space, qx: float, qy: float, k: int, count_empty: bool = False) -> tuple[Rect | None, int]:
    """The rectangle, and the number of visited cells. None for k < 1; the whole space if it holds fewer than k points.

    Cells are visited by rising least distance (ties by row and column) until they hold k points; then
    k points lie within the largest far distance M of the visited cells (by default, of those with
    points), so every answer and every tie lies in a cell whose least distance is at most M. The
    rectangle bounds the circle of radius M, a few ulps wider.

    The walk is done at once: a square around the query grows by doubling, then by halves, until it
    holds k points (look-ups of prefix counts), and only cells no further than its far corner are
    taken from the grid and sorted.
    """
    if k < 1:
        return None, 0
    if prefix.total < k:
        return space.whole, 0
    row, col = space.row_of(qy), space.col_of(qx)

    def square(s: int) -> Rect:
        return Rect(max(0, row - s), min(space.rows - 1, row + s), max(0, col - s), min(space.cols - 1, col + s))

    high = 1
    while prefix.count(square(high)) < k:
        high *= 2
    low = high // 2 if high > 1 else 0
    while low < high:
        middle = (low + high) // 2
        low, high = (low, middle) if prefix.count(square(middle)) >= k else (middle + 1, high)
    box = _around(space, qx, qy, maxdist(space, square(high), qx, qy))
    sums = prefix.sums[box.r0 : box.r1 + 2, box.c0 : box.c1 + 2]
    n = np.diff(np.diff(sums, axis=0), axis=1)
    r, c = np.nonzero(n) if not count_empty else (x.ravel() for x in np.indices(n.shape))
    n = n[r, c]
    w, h = (space.x1 - space.x0) / space.cols, (space.y1 - space.y0) / space.rows
    xlo, ylo = space.x0 + (c + box.c0) * w, space.y0 + (r + box.r0) * h
    xhi, yhi = space.x0 + (c + box.c0 + 1) * w, space.y0 + (r + box.r0 + 1) * h
    near = _length(np.maximum(np.maximum(xlo - qx, 0.0), qx - xhi) / (space.x1 - space.x0), np.maximum(np.maximum(ylo - qy, 0.0), qy - yhi) / (space.y1 - space.y0))
    order = np.lexsort((c, r, near))
    order = order[: int(np.searchsorted(np.cumsum(n[order]), k)) + 1]
    far = _length(np.maximum(abs(qx - xlo), abs(qx - xhi))[order] / (space.x1 - space.x0), np.maximum(abs(qy - ylo), abs(qy - yhi))[order] / (space.y1 - space.y0))
    return _around(space, qx, qy, float(far.max())), len(order)


def _length(dx: np.ndarray, dy: np.ndarray) -> np.ndarray:
    return np.sqrt(dx * dx + dy * dy)


def _around(space: Space, qx: float, qy: float, far: float) -> Rect:
    """The cells that the bounding box of a circle touches."""
    far *= 1 + 1e-12
    dx, dy = far * (space.x1 - space.x0), far * (space.y1 - space.y0)
    return Rect(space.row_of(qy - dy), space.row_of(qy + dy), space.col_of(qx - dx), space.col_of(qx + dx))


def reaches(space: Space, rects: list[Rect], qx: float, qy: float, radius: float) -> bool:
    """Does a set of leaves' rectangles cover the circle, as far as it lies in the space? (The leaves are those that its bounding box touches.)"""
    dx, dy = radius * (space.x1 - space.x0), radius * (space.y1 - space.y0)
    box = Rect(space.row_of(qy - dy), space.row_of(qy + dy), space.col_of(qx - dx), space.col_of(qx + dx))
    covered = sum(max(0, min(r.r1, box.r1) - max(r.r0, box.r0) + 1) * max(0, min(r.c1, box.c1) - max(r.c0, box.c0) + 1) for r in rects)
    return covered == box.cells
