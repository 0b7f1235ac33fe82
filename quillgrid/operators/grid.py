"""Counts of points on the fine grid, and their prefix sums."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from quillgrid.functions.space import Rect, Space, with_cell


def cell_counts(df: DataFrame, space: Space) -> DataFrame:
    """row, col, n of the occupied cells; -1, -1 holds the points outside. One pass over x and y; the shuffle has at most a row for each task and cell."""
    return with_cell(df.select("x", "y"), space).groupBy("row", "col").agg(F.count(F.lit(1)).alias("n"))


class PrefixGrid:
    """Padded two-dimensional prefix sums: the number of points of any rectangle of cells by four look-ups.

    The driver holds rows * cols integers, however many points there are; overflow is the number
    of points outside the space.
    """

    def __init__(self, counts: np.ndarray, overflow: int = 0):
        self.sums = np.zeros((counts.shape[0] + 1, counts.shape[1] + 1), np.int64)
        self.sums[1:, 1:] = counts.cumsum(0).cumsum(1)
        self.overflow = overflow

    @classmethod
    def from_counts(cls, counts: DataFrame, space: Space) -> PrefixGrid:
        found = counts.toArrow()
        row, col, n = (found.column(c).to_numpy() for c in ("row", "col", "n"))
        inside = row >= 0
        dense = np.zeros((space.rows, space.cols), np.int64)
        np.add.at(dense, (row[inside], col[inside]), n[inside])
        return cls(dense, int(n[~inside].sum()))

    @property
    def total(self) -> int:
        return int(self.sums[-1, -1])

    @property
    def counts(self) -> np.ndarray:
        return np.diff(np.diff(self.sums, axis=0), axis=1)

    def count(self, r: Rect) -> int:
        s = self.sums
        return int(s[r.r1 + 1, r.c1 + 1] - s[r.r0, r.c1 + 1] - s[r.r1 + 1, r.c0] + s[r.r0, r.c0])

    def add(self, batch: PrefixGrid) -> None:
        """Prefix sums are linear: those of a batch are added."""
        self.sums += batch.sums
        self.overflow += batch.overflow

    def to_df(self, spark: SparkSession) -> DataFrame:
        """The occupied cells again, for the statistics on disk."""
        counts = self.counts
        row, col = np.nonzero(counts)
        rows = list(zip(row.tolist(), col.tolist(), counts[row, col].tolist(), strict=True)) + ([(-1, -1, self.overflow)] if self.overflow else [])
        return spark.createDataFrame(rows, "row int, col int, n long")


def prefix_df(counts: DataFrame, space: Space) -> DataFrame:
    """row, col, s for every cell of the space: the prefix sums as two window sums, for grids of moderate size."""
    spark = counts.sparkSession
    cells = spark.range(space.rows * space.cols).select((F.col("id") / space.cols).cast("int").alias("row"), (F.col("id") % space.cols).cast("int").alias("col"))
    dense = cells.join(counts, ["row", "col"], "left").select("row", "col", F.coalesce("n", F.lit(0)).alias("n"))
    upto = lambda key, order: Window.partitionBy(key).orderBy(order).rowsBetween(Window.unboundedPreceding, 0)
    along = dense.withColumn("n", F.sum("n").over(upto("row", "col")))
    return along.select("row", "col", F.sum("n").over(upto("col", "row")).alias("s"))


def rect_counts(prefix: DataFrame, rects: DataFrame) -> DataFrame:
    """rid, n for rects (rid, r0, r1, c0, c1): four equi joins on corner cells; the rectangles are the small side."""
    def corner(df, name, row, col):
        p = prefix.select(F.col("row").alias("_r"), F.col("col").alias("_c"), F.col("s").alias(name))
        return df.join(p, (F.col("_r") == row) & (F.col("_c") == col), "left").drop("_r", "_c")

    out = corner(rects, "s11", F.col("r1"), F.col("c1"))
    out = corner(out, "s01", F.col("r0") - 1, F.col("c1"))
    out = corner(out, "s10", F.col("r1"), F.col("c0") - 1)
    out = corner(out, "s00", F.col("r0") - 1, F.col("c0") - 1)
    zero = lambda c: F.coalesce(F.col(c), F.lit(0))
    return out.select("rid", (zero("s11") - zero("s01") - zero("s10") + zero("s00")).alias("n"))


def density(df: DataFrame, space: Space, bands: int = 10, mode: str = "rollup") -> DataFrame:
    """Counts by bands of rows and columns at several resolutions: rollup, cube, or sets (both ends only); nulls mean all."""
    banded = with_cell(df.select("x", "y"), space).where("row >= 0").select((F.floor(F.col("row") * bands / space.rows)).cast("int").alias("row_band"), (F.floor(F.col("col") * bands / space.cols)).cast("int").alias("col_band"))
    if mode == "sets":
        grouped = banded.groupingSets([[F.col("row_band")], [F.col("col_band")]], F.col("row_band"), F.col("col_band"))
    else:
        grouped = getattr(banded, mode)("row_band", "col_band")
    return grouped.agg(F.count(F.lit(1)).alias("n"))


def approx_median_line(df: DataFrame, axis: str = "x", accuracy: int = 10_000) -> DataFrame:
    """The ablation without a grid: one pass with a quantile sketch."""
    return df.agg(F.percentile_approx(axis, 0.5, accuracy).alias("line"))
