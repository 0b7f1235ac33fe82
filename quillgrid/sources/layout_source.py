"""A stored layout as a data source for SQL: options xlo, xhi, ylo, yhi prune leaves.

``spark.dataSource.register(LayoutSource)``, then ``spark.read.format("quillgrid").option("xlo", 5).load(path)``.
Bounds are options, not pushed filters: Spark 4.1 keeps a Python source's reader with its pushed
filters and uses it again for a later scan of the same DataFrame without filters, which would lose
rows. Rows are not filtered within leaves. The engine's own queries are the fast way (vectorised
scan); this one is for a path that pyarrow can read.
"""

from __future__ import annotations

import json
import os

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from quillgrid.functions.space import Space
from quillgrid.operators.tree import OVERFLOW, Tiling


class LeafFile(InputPartition):
    def __init__(self, path: str):
        super().__init__(path)
        self.path = path


class LayoutReader(DataSourceReader):
    def __init__(self, root: str, bounds: dict[str, float]):
        self.root, self.bounds = root, bounds

    def partitions(self) -> list[InputPartition]:
        m = manifest(self.root)
        space, tiling = Space(**m["space"]), Tiling.from_dict(m["tiling"])
        b = self.bounds
        xlo, xhi, ylo, yhi = max(b["xlo"], space.x0), min(b["xhi"], space.x1), max(b["ylo"], space.y0), min(b["yhi"], space.y1)
        rect = space.cells_of(xlo, xhi, ylo, yhi) if xlo <= xhi and ylo <= yhi else None
        return [LeafFile(f"{self.root}/{f}") for i in [*tiling.overlapping(rect), OVERFLOW] for f, _ in m["files"].get(str(i), [])]

    def read(self, partition: InputPartition):
        import pyarrow.parquet as pq

        if partition is not None:
            yield from pq.ParquetFile(partition.path).iter_batches()


def manifest(root: str) -> dict:
    folder = os.path.join(root, "manifests")
    last = max((n for n in os.listdir(folder) if n.endswith(".json")), key=lambda n: int(n[9:-5]))
    with open(os.path.join(folder, last)) as f:
        return json.load(f)


class LayoutSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "quillgrid"

    def _root(self) -> str:
        return self.options["path"].removeprefix("file:").replace("///", "/")

    def schema(self) -> str:
        return manifest(self._root())["schema"]

    def reader(self, schema) -> LayoutReader:
        given = {k.lower(): v for k, v in self.options.items()}
        ends = {"xlo": "-inf", "xhi": "inf", "ylo": "-inf", "yhi": "inf"}
        return LayoutReader(self._root(), {k: float(given.get(k, v)) for k, v in ends.items()})
