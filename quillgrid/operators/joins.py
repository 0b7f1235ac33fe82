"""Joins, set operations and windows that users of a spatial layout need; all are equi joins on cells or time buckets with a residual test."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from quillgrid.functions.space import Space, distance2, in_rect, with_cell


def points_in_rects(points: DataFrame, rects: DataFrame, space: Space) -> DataFrame:
    """rid with each point of rects (rid, xlo, xhi, ylo, yhi): joined on cells, then tested. Points outside the space meet no rectangle."""
    at = lambda v, lo, hi, n: F.greatest(F.lit(0), F.least(F.lit(n - 1), F.floor((v - lo) * n / (hi - lo)))).cast("int")
    inside = rects.where((F.col("xlo") <= F.col("xhi")) & (F.col("ylo") <= F.col("yhi")) & (F.col("xhi") >= space.x0) & (F.col("xlo") <= space.x1) & (F.col("yhi") >= space.y0) & (F.col("ylo") <= space.y1))
    rows = inside.withColumn("row", F.explode(F.sequence(at(F.col("ylo"), space.y0, space.y1, space.rows), at(F.col("yhi"), space.y0, space.y1, space.rows))))
    cells = rows.withColumn("col", F.explode(F.sequence(at(F.col("xlo"), space.x0, space.x1, space.cols), at(F.col("xhi"), space.x0, space.x1, space.cols))))
    return with_cell(points, space).join(cells, ["row", "col"]).where(in_rect(F.col("xlo"), F.col("xhi"), F.col("ylo"), F.col("yhi"))).drop("row", "col", "xlo", "xhi", "ylo", "yhi")


def points_read(points: DataFrame, rects: DataFrame, space: Space) -> DataFrame:
    """Points under any rectangle (ids must be unique)."""
    return points.join(points_in_rects(points.select("pid", "x", "y"), rects, space).select("pid"), "pid", "left_semi")


def points_unread(points: DataFrame, rects: DataFrame, space: Space) -> DataFrame:
    """Points that no rectangle covers (ids must be unique)."""
    return points.join(points_in_rects(points.select("pid", "x", "y"), rects, space).select("pid"), "pid", "left_anti")


def overlap(a: DataFrame, b: DataFrame, bucket: int | None = None, bounded: str = "b") -> DataFrame:
    """Pairs aid, bid of overlapping rectangles of cells, a (aid, r0, r1, c0, c1) and b (bid, ...).

    Without a bucket the bounded side ("a" or "b"), whose number must not grow with the data, is broadcast; with one, both are cut into square buckets of
    that many cells and joined on them, each pair kept in the bucket of its first common cell.
    """
    x, y = (d.toDF(i, *(f"{p}_{c}" for c in ("r0", "r1", "c0", "c1"))) for d, i, p in ((a, "aid", "a"), (b, "bid", "b")))
    met = (F.col("a_r0") <= F.col("b_r1")) & (F.col("b_r0") <= F.col("a_r1")) & (F.col("a_c0") <= F.col("b_c1")) & (F.col("b_c0") <= F.col("a_c1"))
    if bucket is None:
        return (F.broadcast(x).join(y, met) if bounded == "a" else x.join(F.broadcast(y), met)).select("aid", "bid")

    def spread(d, p):
        part = lambda c: F.floor(F.col(f"{p}_{c}") / bucket).cast("int")
        return d.withColumn("br", F.explode(F.sequence(part("r0"), part("r1")))).withColumn("bc", F.explode(F.sequence(part("c0"), part("c1"))))

    home = (F.floor(F.greatest("a_r0", "b_r0") / bucket) == F.col("br")) & (F.floor(F.greatest("a_c0", "b_c0") / bucket) == F.col("bc"))
    return spread(x, "a").join(spread(y, "b"), ["br", "bc"]).where(met & home).select("aid", "bid")


def within(a: DataFrame, b: DataFrame, eps: float, space: Space, salts: int = 1) -> DataFrame:
    """Pairs aid, bid, d2 of points within eps (in units of the bounds' sides).

    Squares of side eps are joined with their 3 x 3 neighbours. Dense squares may be salted: b's
    points are dealt to salts parts, a's go to all of them.
    """
    square = lambda v, lo, hi: F.floor((F.col(v) - lo) / (hi - lo) / eps).cast("long")
    left = a.select(F.col("pid").alias("aid"), F.col("x").alias("ax"), F.col("y").alias("ay"), square("x", space.x0, space.x1).alias("sx"), square("y", space.y0, space.y1).alias("sy"))
    left = left.withColumn("sx", F.explode(F.expr("array(sx - 1, sx, sx + 1)"))).withColumn("sy", F.explode(F.expr("array(sy - 1, sy, sy + 1)"))).withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    right = b.select(F.col("pid").alias("bid"), "x", "y", square("x", space.x0, space.x1).alias("sx"), square("y", space.y0, space.y1).alias("sy"), F.pmod(F.xxhash64("pid"), F.lit(salts)).cast("int").alias("salt"))
    return left.join(right, ["sx", "sy", "salt"]).withColumn("d2", distance2(F.col("ax"), F.col("ay"), space)).where(F.col("d2") <= eps * eps).select("aid", "bid", "d2")


def asof(queries: DataFrame, batches: DataFrame) -> DataFrame:
    """Each query (qid, ts) with the latest batch (batch_id, ts) at or before it (null if none): one union, one sort. Both are logs of bounded number a day; ``day`` splits them."""
    events = queries.select("ts", F.lit(1).alias("kind"), "qid", F.lit(None).cast("long").alias("batch_id")).unionByName(batches.select("ts", F.lit(0).alias("kind"), F.lit(None).cast("long").alias("qid"), "batch_id"))
    day = F.date_trunc("day", "ts")
    within_day = Window.partitionBy("day").orderBy("ts", "kind", "batch_id").rowsBetween(Window.unboundedPreceding, 0)
    found = events.withColumn("day", day).withColumn("own", F.last("batch_id", ignorenulls=True).over(within_day))
    last = batches.groupBy(day.alias("day")).agg(F.max_by("batch_id", F.struct("ts", "batch_id")).alias("last"))
    days = events.select(day.alias("day")).distinct().join(last, "day", "left")
    before = days.withColumn("earlier", F.last("last", ignorenulls=True).over(Window.orderBy("day").rowsBetween(Window.unboundedPreceding, -1)))
    return found.where("kind = 1").join(F.broadcast(before.select("day", "earlier")), "day").select("qid", F.coalesce("own", "earlier").alias("batch_id"))


def within_time(a: DataFrame, b: DataFrame, seconds: int) -> DataFrame:
    """Pairs aid, bid of rows (id, ts) with b at most so many seconds after a: joined on time buckets of that length."""
    slot = lambda c: F.floor(F.unix_seconds(c.cast("timestamp")) / seconds)
    left = a.select(F.col("id").alias("aid"), F.col("ts").alias("ats"), F.explode(F.array(slot(F.col("ts")), slot(F.col("ts")) + 1)).alias("slot"))
    right = b.select(F.col("id").alias("bid"), F.col("ts").alias("bts"), slot(F.col("ts")).alias("slot"))
    gap = F.unix_micros(F.col("bts").cast("timestamp")) - F.unix_micros(F.col("ats").cast("timestamp"))
    return left.join(right, "slot").where(gap.between(0, seconds * 1_000_000)).select("aid", "bid")


def enrich(answers: DataFrame, dim: DataFrame, key: str) -> DataFrame:
    """Answers with a dimension's columns: broadcast or sort-merge, as Spark finds the size."""
    return answers.join(dim, key, "left")


def running_overlap(log: DataFrame, by: Column, order: str = "arrival") -> DataFrame:
    """log with upto: how many queries of the same key came so far, itself included."""
    return log.withColumn("upto", F.count(F.lit(1)).over(Window.partitionBy(by).orderBy(order).rowsBetween(Window.unboundedPreceding, 0)))


def top_per_query(df: DataFrame, k: int, order: list[Column | str]) -> DataFrame:
    """The first k rows of each qid."""
    return df.withColumn("rk", F.row_number().over(Window.partitionBy("qid").orderBy(*order))).where(F.col("rk") <= k)


def union(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.unionByName(b)


def intersect(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.intersectAll(b)


def except_all(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.exceptAll(b)
