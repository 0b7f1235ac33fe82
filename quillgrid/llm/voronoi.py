"""Exact top-k inner products by a Voronoi join of queries and data.

Components x become floor(256 x), so all scores are exact integers. Pivots, the rows of least hash, cut
the space into cells; every row goes to the cell of its nearest pivot. There are as many pivots as
the square root of the rows, up to ``most_pivots`` (they are broadcast). A cell's summary is its
number of rows and its radius (the largest distance to its pivot). For a query q in data cell j with
pivot p and radius r, every score lies within q.p - |q| r and q.p + |q| r. From the lower bounds and
counts follows a score that the k-th best row reaches at least; a query is replicated only to cells
whose upper bound reaches it. Data cells are cut into blocks of a bounded number of rows, whatever
their ids, and a block's queries into groups of a bounded number, so one cell may hold most rows or
be asked by most queries. Each task solves one group on one block by integer matrix products and
returns its best k; the best of all blocks are the result.

The table's width is the most frequent length of its usable vectors (the smaller one of two), decided by
an aggregate. Null vectors, vectors with null or non-finite components and vectors of another length
take no part, nor do rows with a null id. Components and scores are exact as 64-bit integers; a
component or a score that needs more raises an error. Ties go to the smaller id. A row is never its
own neighbour: rows with the query's id are left out. Repeated rows with one id count each. Other
columns are not read, whatever their names; an empty table has no results.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from quillgrid.llm.textcore import release
from quillgrid.session import materialize, ship

SCALE = 256


def nearest(x: np.ndarray, pivots: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The nearest pivot of each row, and the distance to it."""
    p, cell = pivots.astype(float), np.zeros(len(x), np.int64)
    norm, step = (p * p).sum(1), max(1, (1 << 20) // max(1, len(p)))
    far = np.zeros(len(x))
    for at in range(0, len(x), step):
        some = x[at : at + step].astype(float)
        c = (norm - 2 * some @ p.T).argmin(1)
        cell[at : at + step], far[at : at + step] = c, np.sqrt(((some - p[c]) ** 2).sum(1))
    return cell, far


def products(q: np.ndarray, x: np.ndarray) -> np.ndarray:
    """Exact inner products of integer rows, as 64-bit integers."""
    top = int(np.abs(q).max(initial=0)) * int(np.abs(x).max(initial=0)) * max(1, q.shape[1])
    if top < 1 << 53:
        return np.rint(q.astype(np.float64) @ x.astype(np.float64).T).astype(np.int64)
    if top < 1 << 63:
        return q.astype(np.int64) @ x.astype(np.int64).T
    exact = q.astype(object) @ x.astype(object).T
    if exact.size and max(-exact.min(), exact.max()) >= 1 << 63:
        raise OverflowError("a score needs more than 64 bits")
    return exact.astype(np.int64)


def least_scores(q: np.ndarray, pivots: np.ndarray, count: np.ndarray, radius: np.ndarray, k: int) -> np.ndarray:
    """For each query, a score that at least k rows other than itself reach."""
    low = q.astype(float) @ pivots.T.astype(float) - np.linalg.norm(q.astype(float), axis=1)[:, None] * radius
    order = np.argsort(-low, axis=1)
    enough = (np.cumsum(count[order], axis=1) >= k + 1).argmax(1)
    out = np.take_along_axis(low, order, 1)[np.arange(len(q)), enough]
    return np.where(count.sum() >= k + 1, out, -np.inf)


def best(scores: np.ndarray, ids: np.ndarray, own: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Rows (query's place, id, score) of the k best of each row of scores, ties to the smaller id; ids ascend."""
    itself = ids[None, :] == own[:, None]
    order = np.argsort(np.where(itself, np.iinfo(np.int64).max, ~scores), axis=1, kind="stable")[:, :k]  # ~ turns the order around and can't overflow
    top = np.take_along_axis(scores, order, 1)
    keep = ~np.take_along_axis(itself, order, 1)
    return np.nonzero(keep)[0], ids[order][keep], top[keep]


def usable_vectors(data: DataFrame, is_query, id_col: str, vector_col: str) -> tuple[DataFrame | None, int, str]:
    """id, q, x: the rows that take part, with quantised vectors as bytes; the table's width, and the integers' kind."""
    rows = data.select(F.col(f"`{id_col}`").cast("long").alias("id"), F.col(f"`{vector_col}`").cast("array<double>").alias("v"), F.coalesce(is_query, F.lit(False)).alias("q"))
    whole = F.col("id").isNotNull() & (F.size("v") > 0) & F.forall("v", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    rows = rows.where(F.coalesce(whole, F.lit(False)))
    sizes = rows.groupBy(F.size("v").alias("width")).agg(F.count(F.lit(1)).alias("n"), F.max(F.array_max(F.transform("v", F.abs))).alias("top"))
    first = sizes.orderBy(F.desc("n"), "width").limit(1).collect()
    if not first:
        return None, 0, "<i4"
    width, top = first[0]["width"], first[0]["top"]
    if SCALE * top >= 1 << 62:
        raise OverflowError("a component needs more than 64 bits")
    kind = "<i4" if SCALE * top < 1 << 30 else "<i8"

    def quantise(batches):
        release()
        for batch in batches:
            x = np.floor(SCALE * batch.column(1).flatten().to_numpy()).astype(kind).reshape(-1, width)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), pa.array([v.tobytes() for v in x], pa.binary())], names=["id", "q", "x"])

    return materialize(rows.where(F.size("v") == width).select("id", "v", "q").mapInArrow(quantise, "id long, q boolean, x binary")), width, kind


def knn_join(data: DataFrame, is_query, k: int = 5, n_pivots: int | None = None, most_pivots: int = 4096, block_rows: int = 2048, group_rows: int = 4096, id_col: str = "vec_id", vector_col: str = "embedding") -> DataFrame:
    """query_id, rank (int from 1), id, score (long): each query's k best rows of data.

    is_query: a Column that says which rows of data are queries. A task has about block_rows data rows
    and group_rows queries.
    """
    spark = data.sparkSession
    ship(spark)
    schema = "query_id long, rank int, id long, score long"
    out_id = id_col if id_col not in ("query_id", "rank", "score") else "id"
    usable, width, kind = usable_vectors(data, is_query, id_col, vector_col)
    if usable is None:
        return spark.createDataFrame([], schema).withColumnRenamed("id", out_id)
    n_pivots = n_pivots or max(16, min(most_pivots, math.isqrt(usable.count())))
    sample = usable.orderBy(F.xxhash64("id"), "id", "x").limit(n_pivots).select("x").distinct().collect()
    pivots = np.array(sorted(np.frombuffer(r["x"], kind).tolist() for r in sample), np.int64)

    def vectors(raw: list[bytes]) -> np.ndarray:
        return np.frombuffer(b"".join(raw), kind).reshape(-1, width)

    def assign(batches):
        release()
        for batch in batches:
            cell, far = nearest(vectors(batch.column(2).to_pylist()), pivots)
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(cell, pa.int32()), pa.array(far)], names=["id", "q", "x", "cell", "far"])

    placed = materialize(usable.mapInArrow(assign, "id long, q boolean, x binary, cell int, far double"))
    summary = {r["cell"]: r for r in placed.groupBy("cell").agg(F.count(F.lit(1)).alias("n"), F.max("far").alias("far")).collect()}
    count = np.array([summary[c]["n"] if c in summary else 0 for c in range(len(pivots))])
    radius = np.array([summary[c]["far"] if c in summary else 0.0 for c in range(len(pivots))]) * (1 + 1e-9) + 1e-6
    blocks = np.maximum(1, -(-count // block_rows))
    groups = max(1, -(-placed.where("q").count() // group_rows))

    def replicate(batches):
        """The queries of a batch, for each block of the cells that they need and each group of queries, as one row."""
        release()
        for batch in batches:
            ids, x = batch.column(0).to_numpy(), vectors(batch.column(1).to_pylist())
            group = ((ids.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(33)) % np.uint64(groups)).astype(np.int64)
            step = max(1, (1 << 20) // len(pivots))
            for at in range(0, len(ids), step):
                some = x[at : at + step]
                reach = least_scores(some, pivots, count, radius, k)
                high = some.astype(float) @ pivots.T.astype(float) + np.linalg.norm(some.astype(float), axis=1)[:, None] * radius
                need = (high * (1 + np.sign(high) * 1e-9) + 1e-6 >= reach[:, None]) & (count > 0)
                for g in np.unique(group[at : at + step]):
                    own = group[at : at + step] == g
                    out = []
                    for j in np.flatnonzero(need[own].any(0)):
                        on = np.flatnonzero(own & need[:, j])
                        sent = (ids[at + on].astype("<i8").tobytes(), some[on].tobytes())
                        out += [(int(j), b, int(g), *sent) for b in range(blocks[j])]
                    if out:
                        cols = zip(*out, strict=True)
                        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.int32(), pa.int32(), pa.int32(), pa.binary(), pa.binary()), strict=True)], names=["cell", "block", "part", "ids", "xs"])

    def pack(batches):
        """Data rows of one batch, cell and block as one row."""
        release()
        for batch in batches:
            cell, ids, x = batch.column(2).to_numpy(), batch.column(0).to_numpy(), vectors(batch.column(1).to_pylist())
            block = ((ids.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(33)).astype(np.int64) + np.arange(len(ids))) % blocks[cell]
            order = np.lexsort((ids, block, cell))
            edge = np.flatnonzero((np.diff(cell[order], prepend=-1) != 0) | (np.diff(block[order], prepend=-1) != 0))
            some = np.split(order, edge[1:]) if len(order) else []
            yield pa.RecordBatch.from_arrays([pa.array([cell[g[0]] for g in some], pa.int32()), pa.array([block[g[0]] for g in some], pa.int32()), pa.array([ids[g].astype("<i8").tobytes() for g in some], pa.binary()), pa.array([x[g].tobytes() for g in some], pa.binary())], names=["cell", "block", "ids", "xs"])

    def solve(key, left, right):
        """Best k of one block for each of the queries sent to it."""
        ids = np.frombuffer(b"".join(left.column("ids").to_pylist()), "<i8")
        x = vectors(left.column("xs").to_pylist())
        order = np.argsort(ids, kind="stable")
        ids, x = ids[order], x[order]
        out = []
        for q_ids, q_x in zip(right.column("ids").to_pylist(), right.column("xs").to_pylist(), strict=True):
            own, q = np.frombuffer(q_ids, "<i8"), vectors([q_x])
            for at in range(0, len(own), 256):
                where, found, score = best(products(q[at : at + 256], x), ids, own[at : at + 256], k)
                out.append((own[at : at + 256][where], found, score))
        cols = [np.concatenate(c) for c in zip(*out, strict=True)] if out and len(ids) else [np.zeros(0, np.int64)] * 3
        return pa.table([pa.array(c, pa.int64()) for c in cols], names=["query_id", "id", "score"])

    small = "cell int, block int, ids binary, xs binary"
    asked = materialize(placed.where("q").select("id", "x").mapInArrow(replicate, "cell int, block int, part int, ids binary, xs binary"))
    held = placed.select("id", "x", "cell").mapInArrow(pack, small).join(asked.select("cell", "block", (F.col("part") + 0).alias("part")).distinct(), ["cell", "block"])
    on = ["cell", "block", "part"]
    partial = held.groupBy(on).cogroup(asked.groupBy(on)).applyInArrow(solve, "query_id long, id long, score long")
    w = Window.partitionBy("query_id").orderBy(F.desc("score"), "id")
    ranked = partial.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k)
    return ranked.select("query_id", F.col("rank").cast("int").alias("rank"), F.col("id").alias(out_id), "score")
