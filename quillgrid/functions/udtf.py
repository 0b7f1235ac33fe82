"""SQL table function: the cells that a nearest-neighbour query must look at."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

from quillgrid.functions.space import Space
from quillgrid.operators.grid import PrefixGrid
from quillgrid.operators.knn import region
from quillgrid.session import ship


def register_knn_cells(spark: SparkSession, prefix: PrefixGrid, space: Space, name: str = "knn_cells") -> None:
    """``SELECT * FROM knn_cells(qx, qy, k)`` gives row, col, n of the region's occupied cells. The grid goes along with the function; its size is that of the space's cells."""
    ship(spark)

    class KnnCells:
        def eval(self, qx: float, qy: float, k: int):
            rect, _ = region(prefix, space, float(qx), float(qy), int(k))
            if rect:
                counts = prefix.counts
                for r in range(rect.r0, rect.r1 + 1):
                    for c in range(rect.c0, rect.c1 + 1):
                        if counts[r, c]:
                            yield r, c, int(counts[r, c])

    spark.udtf.register(name, udtf(KnnCells, returnType="row int, col int, n long"))
