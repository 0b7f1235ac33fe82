"""The plane: a bounding rectangle with a grid of cells, rectangles of cells, and their Column expressions."""

from __future__ import annotations

import math
from dataclasses import asdict, dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Rect:
    """A closed rectangle of cells: rows r0..r1, columns c0..c1."""

    r0: int
    r1: int
    c0: int
    c1: int

    def overlaps(self, other: Rect) -> bool:
        return self.r0 <= other.r1 and other.r0 <= self.r1 and self.c0 <= other.c1 and other.c0 <= self.c1

    def cut(self, axis: str, line: int) -> tuple[Rect, Rect]:
        """Two halves; the second begins at line."""
        if axis == "row":
            return Rect(self.r0, line - 1, self.c0, self.c1), Rect(line, self.r1, self.c0, self.c1)
        return Rect(self.r0, self.r1, self.c0, line - 1), Rect(self.r0, self.r1, line, self.c1)

    @property
    def cells(self) -> int:
        return (self.r1 - self.r0 + 1) * (self.c1 - self.c0 + 1)


@dataclass(frozen=True)
class Space:
    """Bounds and a grid of rows by cols. Cells are half open, the last of a row or column closed; rows follow y, columns x."""

    x0: float
    x1: float
    y0: float
    y1: float
    rows: int = 1000
    cols: int = 1000

    @property
    def whole(self) -> Rect:
        return Rect(0, self.rows - 1, 0, self.cols - 1)

    def to_dict(self) -> dict:
        return asdict(self)

    def inside(self, x: float, y: float) -> bool:
        return self.x0 <= x <= self.x1 and self.y0 <= y <= self.y1

    def row_of(self, y: float) -> int:
        """The row of y, or of the nearest y inside."""
        return max(0, min(self.rows - 1, math.floor((y - self.y0) * self.rows / (self.y1 - self.y0))))

    def col_of(self, x: float) -> int:
        return max(0, min(self.cols - 1, math.floor((x - self.x0) * self.cols / (self.x1 - self.x0))))

    def cells_of(self, xlo: float, xhi: float, ylo: float, yhi: float) -> Rect | None:
        """The cells that a closed rectangle touches; None if it lies outside."""
        if xlo > xhi or ylo > yhi:
            raise ValueError("a rectangle's low bounds must not exceed its high ones")
        if xhi < self.x0 or xlo > self.x1 or yhi < self.y0 or ylo > self.y1:
            return None
        return Rect(self.row_of(ylo), self.row_of(yhi), self.col_of(xlo), self.col_of(xhi))

    def bounds_of(self, rect: Rect) -> tuple[float, float, float, float]:
        """xlo, xhi, ylo, yhi of a rectangle of cells."""
        w, h = (self.x1 - self.x0) / self.cols, (self.y1 - self.y0) / self.rows
        return self.x0 + rect.c0 * w, self.x0 + (rect.c1 + 1) * w, self.y0 + rect.r0 * h, self.y0 + (rect.r1 + 1) * h


def cell_columns(space: Space, x: Column | str = "x", y: Column | str = "y") -> tuple[Column, Column]:
    """Row and column of a point's cell; -1 for both outside the bounds or for nulls."""
    x, y = (F.col(c) if isinstance(c, str) else c for c in (x, y))
    inside = F.coalesce(x.between(space.x0, space.x1) & y.between(space.y0, space.y1), F.lit(False))
    row = F.least(F.lit(space.rows - 1), F.floor((y - space.y0) * space.rows / (space.y1 - space.y0)))
    col = F.least(F.lit(space.cols - 1), F.floor((x - space.x0) * space.cols / (space.x1 - space.x0)))
    return F.when(inside, row).otherwise(-1).cast("int"), F.when(inside, col).otherwise(-1).cast("int")


def with_cell(df: DataFrame, space: Space) -> DataFrame:
    """df with row and col."""
    row, col = cell_columns(space)
    return df.withColumns({"row": row, "col": col})


def in_rect(xlo, xhi, ylo, yhi, x: str = "x", y: str = "y") -> Column:
    """Closed rectangle; as plain comparisons, so that they reach the Parquet scan."""
    return (F.col(x) >= xlo) & (F.col(x) <= xhi) & (F.col(y) >= ylo) & (F.col(y) <= yhi)


def in_circle(cx, cy, radius, space: Space, x: str = "x", y: str = "y") -> Column:
    return distance2(cx, cy, space, x, y) <= radius * radius


def distance2(qx, qy, space: Space, x: str = "x", y: str = "y") -> Column:
    """Squared distance in units of the bounds' sides."""
    qx, qy = (F.lit(v) if isinstance(v, (int, float)) else v for v in (qx, qy))
    dx, dy = (F.col(x) - qx) / (space.x1 - space.x0), (F.col(y) - qy) / (space.y1 - space.y0)
    return dx * dx + dy * dy


def mindist(space: Space, rect: Rect, qx: float, qy: float) -> float:
    """Least distance of a point to a rectangle of cells, in units of the bounds' sides."""
    xlo, xhi, ylo, yhi = space.bounds_of(rect)
    dx = max(xlo - qx, 0.0, qx - xhi) / (space.x1 - space.x0)
    dy = max(ylo - qy, 0.0, qy - yhi) / (space.y1 - space.y0)
    return math.hypot(dx, dy)


def maxdist(space: Space, rect: Rect, qx: float, qy: float) -> float:
    """Largest distance of a point to a rectangle of cells."""
    xlo, xhi, ylo, yhi = space.bounds_of(rect)
    dx = max(abs(qx - xlo), abs(qx - xhi)) / (space.x1 - space.x0)
    dy = max(abs(qy - ylo), abs(qy - yhi)) / (space.y1 - space.y0)
    return math.hypot(dx, dy)


def mindist_column(space: Space, qx: Column, qy: Column, row: Column, col: Column) -> Column:
    """Squared least distance of a point to a cell, as a Column."""
    w, h = (space.x1 - space.x0) / space.cols, (space.y1 - space.y0) / space.rows
    xlo, ylo = space.x0 + col * w, space.y0 + row * h
    dx = F.greatest(xlo - qx, F.lit(0.0), qx - (xlo + w)) / (space.x1 - space.x0)
    dy = F.greatest(ylo - qy, F.lit(0.0), qy - (ylo + h)) / (space.y1 - space.y0)
    return dx * dx + dy * dy


def maxdist_column(space: Space, qx: Column, qy: Column, row: Column, col: Column) -> Column:
    """Squared largest distance of a point to a cell, as a Column."""
    w, h = (space.x1 - space.x0) / space.cols, (space.y1 - space.y0) / space.rows
    xlo, ylo = space.x0 + col * w, space.y0 + row * h
    dx = F.greatest(F.abs(qx - xlo), F.abs(qx - (xlo + w))) / (space.x1 - space.x0)
    dy = F.greatest(F.abs(qy - ylo), F.abs(qy - (ylo + h))) / (space.y1 - space.y0)
    return dx * dx + dy * dy


def record_bytes(*columns: str) -> Column:
    """Approximate size of a record: its columns as text."""
    return sum((F.coalesce(F.octet_length(F.col(c).cast("string")), F.lit(0)) for c in columns), F.lit(0))


def json_number(column: str, key: str) -> Column:
    """A number in a JSON text, for attribute filters."""
    return F.get_json_object(column, f"$.{key}").cast("double")


def vector_component(column: str, i: int) -> Column:
    return F.get(F.col(column), i).cast("double")
