"""The registered queries of the layout engine, and their DuckDB SQL.

Queries that answer ranges or nearest neighbours run on a stored layout (built once a session for
each view and directory), read its leaf files, and are compared with SQL over the base tables.
"""

from __future__ import annotations

import threading
from collections.abc import Callable
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from quillgrid.functions.space import Rect, Space, in_circle, json_number, mindist_column, with_cell
from quillgrid.operators import baselines, cost, grid, joins, overlap
from quillgrid.operators.adapt import Config
from quillgrid.operators.grid import PrefixGrid
from quillgrid.operators.knn import region
from quillgrid.operators.split import best_split, median_split, median_split_scan
from quillgrid.operators.tree import Tiling, build_kd, build_quad, build_str, uniform_grid
from quillgrid.plans import experiments, workload
from quillgrid.plans.engine import AdaptiveLayout, route
from quillgrid.session import shared_folder, short_shuffles, table
from quillgrid.sources import points

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}
G = 100  #: cells a side of the grids that SQL repeats
_LAYOUTS: dict[tuple, AdaptiveLayout] = {}


def query(name: str, sql: str | None = None) -> Callable[[Query], Query]:
    def add(f: Query) -> Query:
        QUERIES[name] = f
        if sql is not None:
            SQL[name] = sql
        return f

    return add


# --- pieces of SQL ---------------------------------------------------------------------------


def celled(view: str, cells: int = G) -> str:
    """A view with row and col, in DuckDB's SQL."""
    s = points.space_of(view, cells)
    inside = f"x BETWEEN {s.x0!r} AND {s.x1!r} AND y BETWEEN {s.y0!r} AND {s.y1!r}"
    row = f"least({s.rows - 1}, floor((y - {s.y0!r}) * {s.rows} / ({s.y1!r} - {s.y0!r})))"
    col = f"least({s.cols - 1}, floor((x - {s.x0!r}) * {s.cols} / ({s.x1!r} - {s.x0!r})))"
    return f"(SELECT *, CASE WHEN {inside} THEN {row} ELSE -1 END::INTEGER AS \"row\", CASE WHEN {inside} THEN {col} ELSE -1 END::INTEGER AS col FROM ({points.duck(view)}))"


def hist(view: str, cells: int = G) -> str:
    return f'(SELECT "row", col, count(*) AS n FROM {celled(view, cells)} GROUP BY "row", col)'


def values(rects: list[tuple[int, Rect]], key: str = "rid") -> str:
    rows = ", ".join(f"({i}, {r.r0}, {r.r1}, {r.c0}, {r.c1})" for i, r in rects)
    return f"(SELECT * FROM (VALUES {rows}) t({key}, r0, r1, c0, c1))"


def rects_df(spark: SparkSession, rects: list[tuple[int, Rect]], names: str = "rid long, r0 int, r1 int, c0 int, c1 int") -> DataFrame:
    return spark.createDataFrame([(i, r.r0, r.r1, r.c0, r.c1) for i, r in rects], names)


def between(b: tuple[float, float, float, float]) -> str:
    return f"x BETWEEN {b[0]!r} AND {b[1]!r} AND y BETWEEN {b[2]!r} AND {b[3]!r}"


def d2_sql(s: Space, qx: str, qy: str) -> str:
    dx, dy = f"((x - {qx}) / ({s.x1!r} - {s.x0!r}))", f"((y - {qy}) / ({s.y1!r} - {s.y0!r}))"
    return f"({dx} * {dx} + {dy} * {dy})"


def prefix_of(spark: SparkSession, sf_dir: str, view: str, cells: int = G) -> tuple[Space, PrefixGrid]:
    space = points.space_of(view, cells)
    return space, PrefixGrid.from_counts(grid.cell_counts(points.load(spark, sf_dir, view), space), space)


def micro(column: str):
    """A squared distance as an integer of 1e-12, the same in both engines."""
    return F.floor(F.col(column) * 1e12).cast("long").alias(column)


def layout_of(spark: SparkSession, sf_dir: str, view: str, name: str = "shared", cells: int = G, config: Config | None = None, columns: tuple[str, ...] = ("*",)) -> AdaptiveLayout:
    """A stored layout of about 64 leaves; one a session for each name. columns: what it keeps of each point."""
    key = (spark.sparkContext.applicationId, sf_dir, view, name)
    if key not in _LAYOUTS:
        data = points.load(spark, sf_dir, view).select(*columns)
        n = data.count()
        with short_shuffles(spark):
            _LAYOUTS[key] = AdaptiveLayout.init(data, points.space_of(view, cells), shared_folder(spark), config or Config(min_count=max(4, n / 64), adapt=False))
    return _LAYOUTS[key]


def fresh(spark: SparkSession, data: DataFrame, view: str, config: Config, cells: int = G) -> AdaptiveLayout:
    return AdaptiveLayout.init(data, points.space_of(view, cells), shared_folder(spark), config)


# --- initialisation --------------------------------------------------------------------------


def _hist(view: str) -> None:
    @query(f"cell_hist_{view}", f'SELECT "row", col, n FROM {hist(view)}')
    def run(spark, sf_dir):
        return grid.cell_counts(points.load(spark, sf_dir, view), points.space_of(view, G))


for _v in points.VIEWS:
    _hist(_v)

_CELLS = f'(SELECT r."row"::INTEGER AS "row", c.col::INTEGER AS col FROM range({G}) r("row"), range({G}) c(col))'
_PREFIX = f"""(SELECT "row", col, sum(n) OVER (PARTITION BY col ORDER BY "row")::BIGINT AS s FROM (
  SELECT "row", col, sum(coalesce(n, 0)) OVER (PARTITION BY "row" ORDER BY col) AS n FROM {_CELLS} LEFT JOIN {hist("hot")} USING ("row", col)))"""


@query("prefix_sum_grid", f'SELECT "row", col, s FROM {_PREFIX}')
def prefix_sum_grid(spark, sf_dir):
    space = points.space_of("hot", G)
    return grid.prefix_df(grid.cell_counts(points.load(spark, sf_dir, "hot"), space), space)


RECTS = [(1, Rect(0, 99, 0, 99)), (2, Rect(0, 0, 0, 0)), (3, Rect(60, 80, 10, 30)), (4, Rect(20, 29, 70, 85)), (5, Rect(50, 54, 48, 52)), (6, Rect(99, 99, 0, 99)), (7, Rect(0, 99, 99, 99)), (8, Rect(33, 66, 33, 66))]
_RECT_COUNTS = f'SELECT rid::BIGINT AS rid, coalesce(sum(n), 0)::BIGINT AS n FROM {values(RECTS)} LEFT JOIN {hist("hot")} ON "row" BETWEEN r0 AND r1 AND col BETWEEN c0 AND c1 GROUP BY rid'


@query("rect_counts", _RECT_COUNTS)
def rect_counts(spark, sf_dir):
    return grid.rect_counts(prefix_sum_grid(spark, sf_dir), rects_df(spark, RECTS))


@query("rect_counts_lookup", _RECT_COUNTS)
def rect_counts_lookup(spark, sf_dir):
    _, prefix = prefix_of(spark, sf_dir, "hot")
    return spark.createDataFrame([(i, prefix.count(r)) for i, r in RECTS], "rid long, n long")


@query("min_count", "SELECT count(*)::BIGINT AS n_points, sum(strlen(text))::BIGINT AS total_bytes, floor(65536 / (sum(strlen(text)) / count(*)))::BIGINT AS min_count FROM documents")
def min_count(spark, sf_dir):
    r = table(spark, sf_dir, "documents").agg(F.count(F.lit(1)).alias("n"), F.sum(F.octet_length("text")).alias("b")).first()
    return spark.createDataFrame([(r["n"], r["b"], int(cost.min_count(65536, r["b"], r["n"])))], "n_points long, total_bytes long, min_count long")


def _split_sql(nodes: str, counts: str) -> str:
    """For each node (node, r0, r1, c0, c1): its most even line; ties to rows, then the lower line."""
    tried = " UNION ALL ".join(
        f"SELECT node, '{axis}' AS axis, {i} AS o, line, sum(CASE WHEN {cell} < line THEN n ELSE 0 END) AS n1, sum(n) AS n FROM (SELECT *, unnest(range({lo} + 1, {hi} + 1)) AS line FROM {nodes}) JOIN {counts} ON \"row\" BETWEEN r0 AND r1 AND col BETWEEN c0 AND c1 GROUP BY node, line"
        for i, (axis, cell, lo, hi) in enumerate((("row", '"row"', "r0", "r1"), ("col", "col", "c0", "c1")))
    )
    return f"(SELECT node, axis, line, n1::BIGINT AS n1, (n - n1)::BIGINT AS n2 FROM ({tried}) QUALIFY row_number() OVER (PARTITION BY node ORDER BY abs(2 * n1 - n), o, line) = 1)"


_WHOLE = f"(SELECT 1 AS node, 0 AS r0, {G - 1} AS r1, 0 AS c0, {G - 1} AS c1)"
_ROOTS = " UNION ALL ".join(f"SELECT '{v}' AS view, axis, line::INTEGER AS line, n1, n2 FROM {_split_sql(_WHOLE, hist(v))}" for v in ("events", "hot", "lineitem"))


@query("median_split_root", _ROOTS)
def median_split_root(spark, sf_dir):
    rows = []
    for view in ("events", "hot", "lineitem"):
        space, prefix = prefix_of(spark, sf_dir, view)
        s = median_split(prefix, space.whole)
        rows.append((view, s.axis, s.line, s.n1, s.n2))
    return spark.createDataFrame(rows, "view string, axis string, line int, n1 long, n2 long")


@query("median_split_scan", f"SELECT axis, line::INTEGER AS line, n1, n2 FROM {_split_sql('(SELECT 1 AS node, 0 AS r0, 15 AS r1, 0 AS c0, 15 AS c1)', hist('hot', 16))}")
def median_split_by_scan(spark, sf_dir):
    space = points.space_of("hot", 16)
    s = median_split_scan(points.load(spark, sf_dir, "hot").select("x", "y"), space, space.whole)
    return spark.createDataFrame([(s.axis, s.line, s.n1, s.n2)], "axis string, line int, n1 long, n2 long")


def _kd_sql(view: str, depth: int) -> str:
    """WITH list: nodes0, nodes1, ...: rectangles of a k-d tree of equal depth."""
    parts = [f"h AS {hist(view)}", f"nodes0 AS {_WHOLE}"]
    for d in range(depth):
        parts.append(f"s{d} AS {_split_sql(f'nodes{d}', 'h')}")
        halves = [
            "SELECT 2 * node AS node, r0, CASE WHEN axis = 'row' THEN line - 1 ELSE r1 END AS r1, c0, CASE WHEN axis = 'col' THEN line - 1 ELSE c1 END AS c1",
            "SELECT 2 * node + 1 AS node, CASE WHEN axis = 'row' THEN line ELSE r0 END AS r0, r1, CASE WHEN axis = 'col' THEN line ELSE c0 END AS c0, c1",
        ]
        parts.append(f"nodes{d + 1} AS (" + " UNION ALL ".join(f"{h} FROM nodes{d} JOIN s{d} USING (node)" for h in halves) + ")")
    return "WITH " + ", ".join(parts)


_COUNTED = '(SELECT r0, r1, c0, c1, coalesce(sum(n), 0)::BIGINT AS n_points FROM {nodes} LEFT JOIN {h} ON "row" BETWEEN r0 AND r1 AND col BETWEEN c0 AND c1 GROUP BY r0, r1, c0, c1)'
_AS_INT = "r0::INTEGER AS r0, r1::INTEGER AS r1, c0::INTEGER AS c0, c1::INTEGER AS c1, n_points"


@query("kd_leaf_counts_depth3", f"{_kd_sql('hot', 3)} SELECT {_AS_INT} FROM {_COUNTED.format(nodes='nodes3', h='h')}")
def kd_leaf_counts_depth3(spark, sf_dir):
    space, prefix = prefix_of(spark, sf_dir, "hot")
    return build_kd(prefix, space, 0, depth=3).to_df(spark, prefix).drop("leaf_id")


_GRID16 = uniform_grid(points.space_of("hot", G), 16)


@query("uniform_grid_leaf_counts", f"SELECT {_AS_INT} FROM {_COUNTED.format(nodes=values(sorted(_GRID16.leaves.items())), h=hist('hot'))}")
def uniform_grid_leaf_counts(spark, sf_dir):
    _, prefix = prefix_of(spark, sf_dir, "hot")
    return _GRID16.to_df(spark, prefix).drop("leaf_id")


def _balance_sql() -> str:
    stats = "count(*)::BIGINT AS leaves, max(n_points)::BIGINT AS largest, min(n_points)::BIGINT AS smallest, sum(n_points)::BIGINT AS points"
    return f"{_kd_sql('hot', 4)} SELECT 'kd' AS layout, {stats} FROM {_COUNTED.format(nodes='nodes4', h='h')} UNION ALL SELECT 'grid', {stats} FROM {_COUNTED.format(nodes=values(sorted(_GRID16.leaves.items())), h='h')}"


@query("grid_balance_stats", _balance_sql())
def grid_balance_stats(spark, sf_dir):
    space, prefix = prefix_of(spark, sf_dir, "hot")
    out = None
    for name, tiling in (("kd", build_kd(prefix, space, 0, depth=4)), ("grid", _GRID16)):
        stats = tiling.to_df(spark, prefix).agg(F.lit(name).alias("layout"), F.count(F.lit(1)).alias("leaves"), F.max("n_points").alias("largest"), F.min("n_points").alias("smallest"), F.sum("n_points").alias("points"))
        out = stats if out is None else out.union(stats)
    return out


def _tiling_check(name: str, build: Callable[[PrefixGrid, Space], Tiling]) -> None:
    @query(f"tiling_{name}", f"SELECT {G * G}::BIGINT AS cells, true AS disjoint, count(*)::BIGINT AS points FROM {celled('hot')} WHERE \"row\" >= 0")
    def run(spark, sf_dir):
        space, prefix = prefix_of(spark, sf_dir, "hot")
        t = build(prefix, space)
        seen = [(r, c) for q in t.leaves.values() for r in range(q.r0, q.r1 + 1) for c in range(q.c0, q.c1 + 1)]
        return spark.createDataFrame([(len(seen), len(set(seen)) == len(seen), sum(prefix.count(q) for q in t.leaves.values()))], "cells long, disjoint boolean, points long")


_tiling_check("kd", lambda p, s: build_kd(p, s, p.total / 64))
_tiling_check("quadtree", lambda p, s: build_quad(p, s, p.total / 256))
_tiling_check("packed", lambda p, s: build_str(p, s, 30))
_tiling_check("uniform", lambda p, s: uniform_grid(s, 30))


# --- ranges ----------------------------------------------------------------------------------

BOUNDS = {
    "events": (1_704_400_000_000_000.0, 1_705_000_000_000_000.0, 10.0, 90.0),
    "lineitem": (20_000.0, 30_000.0, 9_500.0, 9_900.0),
    "hot": (205_000.0, 240_000.0, 680_000.0, 715_000.0),
    "orders": (9_400.0, 9_700.0, 50_000.0, 120_000.0),
    "emb": (-0.1, 0.1, 0.0, 0.5),
    "docs": (1_000.0, 4_000.0, 100.0, 600.0),
}
_KEEP = {"events": ("pid", "x", "y", "event_type"), "lineitem": ("pid", "x", "y", "l_linenumber"), "hot": ("pid", "x", "y", "l_orderkey"), "orders": ("pid", "x", "y"), "emb": ("pid", "x", "y", "label"), "docs": ("pid", "x", "y", "lang")}


def _range(view: str) -> None:
    @query(f"range_{view}", f"SELECT {', '.join(_KEEP[view])} FROM ({points.duck(view)}) WHERE {between(BOUNDS[view])}")
    def run(spark, sf_dir):
        return layout_of(spark, sf_dir, view).range(*BOUNDS[view]).select(*_KEEP[view])


for _v in points.VIEWS:
    _range(_v)


@query("range_attr_filter", f"SELECT pid, x, y FROM ({points.duck('lineitem')}) WHERE {between(BOUNDS['lineitem'])} AND l_returnflag = 'R'")
def range_attr_filter(spark, sf_dir):
    return layout_of(spark, sf_dir, "lineitem").range(*BOUNDS["lineitem"], where=F.col("l_returnflag") == "R").select("pid", "x", "y")


@query("range_json_filter", f"SELECT pid, x, y FROM ({points.duck('events')}) WHERE {between(BOUNDS['events'])} AND CAST(json_extract_string(props, '$.k') AS DOUBLE) >= 5")
def range_json_filter(spark, sf_dir):
    return layout_of(spark, sf_dir, "events").range(*BOUNDS["events"], where=json_number("props", "k") >= 5).select("pid", "x", "y")


@query("range_empty", f"SELECT pid, x, y FROM ({points.duck('hot')}) WHERE x > 1e7")
def range_empty(spark, sf_dir):
    return layout_of(spark, sf_dir, "hot").range(1.1e7, 1.2e7, 0.0, 1.0).select("pid", "x", "y")


@query("range_whole_space", f"SELECT count(*)::BIGINT AS n FROM ({points.duck('events')})")
def range_whole_space(spark, sf_dir):
    s = points.space_of("events")
    return layout_of(spark, sf_dir, "events").range(s.x0, s.x1, s.y0, s.y1).agg(F.count(F.lit(1)).alias("n"))


_HS = points.space_of("hot", G)
BATCH = [(i, _HS.bounds_of(workload.around(_HS, r, c, 3, i, 7, 3))) for i, (r, c) in enumerate([(70, 22), (25, 78), (52, 50), (82, 85), (16, 15)] * 4)]
_BATCH = "(SELECT * FROM (VALUES " + ", ".join(f"({i}, {a!r}::DOUBLE, {b!r}::DOUBLE, {c!r}::DOUBLE, {d!r}::DOUBLE)" for i, (a, b, c, d) in BATCH) + ") t(qid, xlo, xhi, ylo, yhi))"


def batch_df(spark: SparkSession, key: str = "qid") -> DataFrame:
    return spark.createDataFrame([(i, *b) for i, b in BATCH], f"{key} long, xlo double, xhi double, ylo double, yhi double")


@query("range_hot_batch", f"SELECT qid::BIGINT AS qid, pid, p.x, p.y FROM {_BATCH} q JOIN ({points.duck('hot')}) p ON p.x BETWEEN xlo AND xhi AND p.y BETWEEN ylo AND yhi")
def range_hot_batch(spark, sf_dir):
    return layout_of(spark, sf_dir, "hot").range_batch(batch_df(spark)).select("qid", "pid", "x", "y")


_HOT_RANGE = f"SELECT pid, x, y FROM ({points.duck('hot')}) WHERE {between(BOUNDS['hot'])}"


@query("full_scan_range", _HOT_RANGE)
def full_scan_range(spark, sf_dir):
    return baselines.full_scan_range(points.load(spark, sf_dir, "hot"), *BOUNDS["hot"]).select("pid", "x", "y")


@query("static_grid_range", _HOT_RANGE)
def static_grid_range(spark, sf_dir):
    return baselines.static_grid(points.load(spark, sf_dir, "hot"), _HS, shared_folder(spark), 16).range(*BOUNDS["hot"]).select("pid", "x", "y")


@query("static_kd_range", _HOT_RANGE)
def static_kd_range(spark, sf_dir):
    data = points.load(spark, sf_dir, "hot")
    return baselines.static_kd(data, _HS, shared_folder(spark), data.count() / 32).range(*BOUNDS["hot"]).select("pid", "x", "y")


@query("circle_range", f"SELECT pid, x, y FROM ({points.duck('hot')}) WHERE {d2_sql(_HS, '500000.0', '520000.0')} <= 0.01 * 0.01")
def circle_range(spark, sf_dir):
    return layout_of(spark, sf_dir, "hot").range(490_000.0, 510_000.0, 510_000.0, 530_000.0, where=in_circle(500000.0, 520000.0, 0.01, _HS)).select("pid", "x", "y")


# --- nearest neighbours ----------------------------------------------------------------------


def _knn_sql(view: str, qx: float, qy: float, k: int) -> str:
    d2 = d2_sql(points.space_of(view), repr(qx), repr(qy))
    return f"SELECT pid, floor({d2} * 1e12)::BIGINT AS d2 FROM ({points.duck(view)}) ORDER BY {d2}, pid LIMIT {k}"


def _knn(name: str, view: str, qx: float, qy: float, k: int) -> None:
    @query(name, _knn_sql(view, qx, qy, k))
    def run(spark, sf_dir):
        return layout_of(spark, sf_dir, view).knn(qx, qy, k).select("pid", micro("d2"))


_knn("knn_events_k10", "events", 1_704_900_000_000_000.0, 42.0, 10)
_knn("knn_hot_k100", "hot", 221_000.0, 699_000.0, 100)
_knn("knn_outside_k5", "hot", -50_000.0, 1_200_000.0, 5)
_knn("knn_more_than_all", "emb", 0.0, 0.0, 100_000)


@query("knn_iterative_answer", _knn_sql("hot", 500_000.0, 521_000.0, 50))
def knn_iterative_answer(spark, sf_dir):
    answer, _ = baselines.iterative_knn(layout_of(spark, sf_dir, "hot"), 500_000.0, 521_000.0, 50)
    return answer.select("pid", micro("d2"))


@query("knn_full_scan", _knn_sql("hot", 500_000.0, 521_000.0, 50))
def knn_full_scan(spark, sf_dir):
    return baselines.full_scan_knn(points.load(spark, sf_dir, "hot"), _HS, 500_000.0, 521_000.0, 50).select("pid", micro("d2"))


def _focal_sql(source: str, key: str, bal: str, every: int) -> str:
    q = f"(SELECT {key} AS qid, ({key} * 7919 % 1000) * 1000.0 + 0.5 AS qx, ({bal} + 1000) / 11000 * 1000000 AS qy, 1 + {key} % 10 AS k FROM {source} WHERE {key} % {every} = 0)"
    return f"SELECT qid, rk::INTEGER AS rk, pid, floor(d2 * 1e12)::BIGINT AS d2 FROM (SELECT qid, k, pid, d2, row_number() OVER (PARTITION BY qid ORDER BY d2, pid) AS rk FROM (SELECT qid, k, pid, {d2_sql(_HS, 'qx', 'qy')} AS d2 FROM {q} q, ({points.duck('hot')}) p)) WHERE rk <= k"


def focal(spark: SparkSession, sf_dir: str, source: str, key: str, bal: str, every: int) -> DataFrame:
    """A stated set of focal points, which grows with the table: the rows whose key is divisible by ``every``."""
    return table(spark, sf_dir, source).where(F.col(key) % every == 0).select(F.col(key).alias("qid"), ((F.col(key) * 7919 % 1000) * 1000.0 + 0.5).alias("qx"), ((F.col(bal) + 1000) / 11000 * 1000000).alias("qy"), (1 + F.col(key) % 10).alias("k"))


def nearest_of(spark: SparkSession, sf_dir: str, queries: DataFrame) -> DataFrame:
    """Nearest points of the hot view for many focal points: on a layout whose cells are the view's own, as a region has a few cells and all their points are compared; it keeps no more of a point than the answers have."""
    return layout_of(spark, sf_dir, "hot", "fine", points.space_of("hot").rows, columns=("pid", "x", "y")).knn_batch(queries).select("qid", "rk", "pid", micro("d2"))


@query("knn_customer_batch", _focal_sql("customer", "c_custkey", "c_acctbal", 20))
def knn_customer_batch(spark, sf_dir):
    return nearest_of(spark, sf_dir, focal(spark, sf_dir, "customer", "c_custkey", "c_acctbal", 20))


@query("knn_supplier_batch", _focal_sql("supplier", "s_suppkey", "s_acctbal", 1))
def knn_supplier_batch(spark, sf_dir):
    return nearest_of(spark, sf_dir, focal(spark, sf_dir, "supplier", "s_suppkey", "s_acctbal", 1))


_W = "10000.0"
_MIND = f"(SELECT greatest(\"col\" * {_W} - 500000.0, 0.0, 500000.0 - (\"col\" * {_W} + {_W})) / 1000000.0 AS dx, greatest(\"row\" * {_W} - 520000.0, 0.0, 520000.0 - (\"row\" * {_W} + {_W})) / 1000000.0 AS dy, \"row\", col FROM {_CELLS})"


@query("knn_mindist_cells", f'SELECT "row", col, round(dx * dx + dy * dy, 9) AS d2 FROM {_MIND}')
def knn_mindist_cells(spark, sf_dir):
    cells = spark.range(G * G).select((F.col("id") / G).cast("int").alias("row"), (F.col("id") % G).cast("int").alias("col"))
    return cells.select("row", "col", F.round(mindist_column(_HS, F.lit(500_000.0), F.lit(520_000.0), F.col("row"), F.col("col")), 9).alias("d2"))


def _regions_sql() -> str:
    """Cells by least distance until they hold k points; the largest far distance of those visited bounds the region."""
    q, side, m = (500_000.0, 521_000.0), 1000.0, 1000
    cells = f"(SELECT r AS \"row\", c AS col, coalesce(n, 0) AS n FROM range({m}) a(r) CROSS JOIN range({m}) b(c) LEFT JOIN {hist('hot', m)} h ON h.\"row\" = r AND h.col = c)"
    parts = []
    for axis, at, v in (("x", "col", q[0]), ("y", '"row"', q[1])):
        parts += [f"greatest(greatest({at} * {side} - {v}, 0.0), {v} - ({at} + 1) * {side}) / 1000000.0 AS near_{axis}", f"greatest(abs({v} - {at} * {side}), abs({v} - ({at} + 1) * {side})) / 1000000.0 AS far_{axis}"]
    out = []
    for k in (1, 10, 100, 1000):
        for empty in ("false", "true"):
            seen = f"(SELECT *, sum(n) OVER (ORDER BY sqrt(near_x * near_x + near_y * near_y), \"row\", col ROWS UNBOUNDED PRECEDING) - n AS before FROM (SELECT *, {', '.join(parts)} FROM {cells}) WHERE {empty} OR n > 0)"
            reach = f"(SELECT max(sqrt(far_x * far_x + far_y * far_y)) * (1 + 1e-12) AS far, count(*) AS visited FROM {seen} WHERE before < {k})"
            edge = lambda v, sign: f"greatest(0, least({m - 1}, floor(({v} {sign} far * 1000000.0) * {m} / 1000000.0)))::INTEGER"
            out.append(f"SELECT {k} AS k, {empty} AS count_empty, {edge(q[1], '-')} AS r0, {edge(q[1], '+')} AS r1, {edge(q[0], '-')} AS c0, {edge(q[0], '+')} AS c1, visited FROM {reach}")
    return f"SELECT k, count_empty, r0, r1, c0, c1, visited::INTEGER AS visited, (SELECT coalesce(sum(n), 0) FROM {hist('hot', m)} h WHERE h.\"row\" BETWEEN r0 AND r1 AND h.col BETWEEN c0 AND c1)::BIGINT AS points FROM ({' UNION ALL '.join(out)})"


@query("knn_regions", _regions_sql())
def knn_regions(spark, sf_dir):
    space, prefix = prefix_of(spark, sf_dir, "hot", 1000)
    rows = []
    for k in (1, 10, 100, 1000):
        for empty in (False, True):
            rect, visited = region(prefix, space, 500_000.0, 521_000.0, k, empty)
            rows.append((k, empty, rect.r0, rect.r1, rect.c0, rect.c1, visited, prefix.count(rect)))
    return spark.createDataFrame(rows, "k int, count_empty boolean, r0 int, r1 int, c0 int, c1 int, visited int, points long")


@query("knn_rounds")
def knn_rounds(spark, sf_dir):
    layout = layout_of(spark, sf_dir, "hot")
    rows = [(k, baselines.iterative_knn(layout, qx, qy, k)[1], 1) for k in (1, 10, 100) for qx, qy in ((220_000.0, 700_000.0), (505_000.0, 515_000.0))]
    return spark.createDataFrame(rows, "k int, rounds_iterative int, rounds_one int")


# --- workload, cost model, splits ------------------------------------------------------------

#: One range query for each order: cells of a 40 x 40 grid around its date and price.
Q = 40
_OS = points.space_of("orders", Q)
_OQ = f"(SELECT o_orderkey AS qid, greatest(0, \"row\" - w)::INTEGER AS r0, least({Q - 1}, \"row\" + w)::INTEGER AS r1, greatest(0, col - w)::INTEGER AS c0, least({Q - 1}, col + w)::INTEGER AS c1 FROM (SELECT pid AS o_orderkey, \"row\", col, CAST(substr(o_orderpriority, 1, 1) AS INTEGER) AS w FROM {celled('orders', Q)} WHERE \"row\" >= 0))"


def order_queries(spark: SparkSession, sf_dir: str) -> DataFrame:
    """qid, r0, r1, c0, c1; arrival by key, half-width by priority."""
    p = with_cell(points.load(spark, sf_dir, "orders"), _OS).where("row >= 0").withColumn("w", F.substring("o_orderpriority", 1, 1).cast("int"))
    return p.select(F.col("pid").alias("qid"), F.greatest(F.lit(0), F.col("row") - F.col("w")).alias("r0"), F.least(F.lit(Q - 1), F.col("row") + F.col("w")).alias("r1"), F.greatest(F.lit(0), F.col("col") - F.col("w")).alias("c0"), F.least(F.lit(Q - 1), F.col("col") + F.col("w")).alias("c1"))


def logged(spark: SparkSession, sf_dir: str) -> overlap.OverlapGrid:
    """The log's counters; equal rectangles, of which the grid allows a bounded number, come to the driver once with their number."""
    out = overlap.OverlapGrid(Q, Q)
    for r in order_queries(spark, sf_dir).groupBy("r0", "r1", "c0", "c1").count().collect():
        out.add(Rect(r["r0"], r["r1"], r["c0"], r["c1"]), r["count"])
    return out


_COUNTERS = f"""SELECT "row"::INTEGER AS "row", col::INTEGER AS col, count(*)::BIGINT AS c1, count(*) FILTER (col = c0)::BIGINT AS c2, count(*) FILTER ("row" = r0)::BIGINT AS c3, count(*) FILTER (col = c0 AND "row" = r0)::BIGINT AS c4
FROM (SELECT *, unnest(range(c0, c1 + 1)) AS col FROM (SELECT *, unnest(range(r0, r1 + 1)) AS "row" FROM {_OQ})) GROUP BY "row", col"""


@query("overlap_counters", _COUNTERS)
def overlap_counters(spark, sf_dir):
    return overlap.counters_df(order_queries(spark, sf_dir))


@query("overlap_counters_lookup", _COUNTERS)
def overlap_counters_lookup(spark, sf_dir):
    c1, c2, c3, c4 = logged(spark, sf_dir).counters()
    return spark.createDataFrame([(r, c, int(c1[r, c]), int(c2[r, c]), int(c3[r, c]), int(c4[r, c])) for r in range(Q) for c in range(Q) if c1[r, c]], "row int, col int, c1 long, c2 long, c3 long, c4 long")


_UNIT = uniform_grid(_OS, 25)
_LEAVES = values(sorted(_UNIT.leaves.items()), "leaf_id")
_MET = "l.r0 <= q.r1 AND q.r0 <= l.r1 AND l.c0 <= q.c1 AND q.c0 <= l.c1"
_LEAF_O = f"SELECT leaf_id::BIGINT AS rid, count(qid)::BIGINT AS o FROM {_LEAVES} l LEFT JOIN {_OQ} q ON {_MET} GROUP BY leaf_id"


@query("overlap_counts_leaves", _LEAF_O)
def overlap_counts_leaves(spark, sf_dir):
    log = logged(spark, sf_dir)
    return spark.createDataFrame([(i, int(log.count(r))) for i, r in sorted(_UNIT.leaves.items())], "rid long, o long")


@query("overlap_counts_scan", _LEAF_O)
def overlap_counts_scan(spark, sf_dir):
    q = order_queries(spark, sf_dir).select(F.col("r0").alias("qr0"), F.col("r1").alias("qr1"), F.col("c0").alias("qc0"), F.col("c1").alias("qc1"))
    return overlap.count_scan(q, rects_df(spark, sorted(_UNIT.leaves.items())))


_LEAF_N = f'(SELECT leaf_id, r0, r1, c0, c1, coalesce(sum(n), 0) AS n_points FROM {_LEAVES} LEFT JOIN {hist("orders", Q)} ON "row" BETWEEN r0 AND r1 AND col BETWEEN c0 AND c1 GROUP BY ALL)'


@query("layout_cost_grid", f"SELECT coalesce(sum(n_points), 0)::BIGINT AS cost FROM {_LEAF_N} l JOIN {_OQ} q ON {_MET}")
def layout_cost_grid(spark, sf_dir):
    _, prefix = prefix_of(spark, sf_dir, "orders", Q)
    q = order_queries(spark, sf_dir).select(F.col("r0").alias("qr0"), F.col("r1").alias("qr1"), F.col("c0").alias("qc0"), F.col("c1").alias("qc1"))
    return cost.layout_cost_df(_UNIT.to_df(spark, prefix), q)


@query("layout_cost_lookup", SQL["layout_cost_grid"])
def layout_cost_lookup(spark, sf_dir):
    _, prefix = prefix_of(spark, sf_dir, "orders", Q)
    log = logged(spark, sf_dir)
    return spark.createDataFrame([(int(cost.layout_cost((log.count(r), prefix.count(r)) for r in _UNIT.leaves.values())),)], "cost long")


def _drops_sql() -> str:
    """Every line of every leaf of a coarse tiling: points and queries of both halves, and the drop."""
    def half(axis: str, lo: str, hi: str) -> str:
        a = {"row": f"l.r0 <= q.r1 AND q.r0 < line AND l.c0 <= q.c1 AND q.c0 <= l.c1", "col": "l.c0 <= q.c1 AND q.c0 < line AND l.r0 <= q.r1 AND q.r0 <= l.r1"}[axis]
        b = {"row": "line <= q.r1 AND q.r0 <= l.r1 AND l.c0 <= q.c1 AND q.c0 <= l.c1", "col": "line <= q.c1 AND q.c0 <= l.c1 AND l.r0 <= q.r1 AND q.r0 <= l.r1"}[axis]
        cell = '"row"' if axis == "row" else "col"
        lines = f"(SELECT leaf_id, r0, r1, c0, c1, n_points, unnest(range({lo} + 1, {hi} + 1)) AS line FROM {_LEAF_N})"
        return f"""SELECT leaf_id, '{axis}' AS axis, line, n_points AS n, (SELECT coalesce(sum(n), 0) FROM {hist("orders", Q)} h WHERE h."row" BETWEEN l.r0 AND l.r1 AND h.col BETWEEN l.c0 AND l.c1 AND h.{cell} < line) AS n1,
          (SELECT count(*) FROM {_OQ} q WHERE {_MET}) AS o, (SELECT count(*) FROM {_OQ} q WHERE {a}) AS o1, (SELECT count(*) FROM {_OQ} q WHERE {b}) AS o2 FROM {lines} l"""

    return f"(SELECT *, n - n1 AS n2, o * n - o1 * n1 - o2 * (n - n1) AS saved FROM ({half('row', 'r0', 'r1')} UNION ALL {half('col', 'c0', 'c1')}))"


_LEAST = 10


def _drop_rows(spark, sf_dir) -> list[tuple]:
    from quillgrid.operators.split import AXES, lines

    _, prefix = prefix_of(spark, sf_dir, "orders", Q)
    log, rows = logged(spark, sf_dir), []
    log.settle()
    for i, r in sorted(_UNIT.leaves.items()):
        o, n = int(log.count(r)), prefix.count(r)
        for axis in AXES:
            for line in lines(r, axis):
                a, b = r.cut(axis, line)
                n1, o1, o2 = prefix.count(a), int(log.count(a)), int(log.count(b))
                rows.append((i, axis, line, n1, n - n1, int(cost.drop(o, n, o1, n1, o2, n - n1)), cost.rewrite(n), cost.admit(cost.drop(o, n, o1, n1, o2, n - n1), n1, n - n1, _LEAST)))
    return rows


_DROP_SCHEMA = "leaf_id int, axis string, line int, n1 long, n2 long, saved long, rewrite long, admitted boolean"
_DROPS = f"SELECT leaf_id::INTEGER AS leaf_id, axis, line::INTEGER AS line, n1::BIGINT AS n1, n2::BIGINT AS n2, saved::BIGINT AS saved, (2 * n)::BIGINT AS rewrite, (saved > 2 * n AND least(n1, n2) > {_LEAST}) AS admitted FROM {_drops_sql()}"


@query("split_drop_table", _DROPS)
def split_drop_table(spark, sf_dir):
    return spark.createDataFrame(_drop_rows(spark, sf_dir), _DROP_SCHEMA)


@query("split_admission_table", f"SELECT leaf_id, axis, line, saved FROM ({_DROPS}) WHERE admitted")
def split_admission_table(spark, sf_dir):
    return split_drop_table(spark, sf_dir).where("admitted").select("leaf_id", "axis", "line", "saved")


@query("best_split_exhaustive", f"SELECT leaf_id, max(saved)::BIGINT AS saved FROM ({_DROPS}) GROUP BY leaf_id")
def best_split_exhaustive(spark, sf_dir):
    _, prefix = prefix_of(spark, sf_dir, "orders", Q)
    log = logged(spark, sf_dir)
    return spark.createDataFrame([(i, int(best_split(prefix, log, r, "exhaustive")[0])) for i, r in sorted(_UNIT.leaves.items())], "leaf_id int, saved long")


@query("split_policies")
def split_policies(spark, sf_dir):
    _, prefix = prefix_of(spark, sf_dir, "orders", Q)
    log = logged(spark, sf_dir)
    rows = [(i, p, *(lambda f: (f[1].axis, f[1].line, int(f[0])))(best_split(prefix, log, r, p))) for i, r in sorted(_UNIT.leaves.items()) for p in ("balance_probe", "balance_final", "exhaustive")]
    return spark.createDataFrame(rows, "leaf_id int, policy string, axis string, line int, saved long")


_CYCLE = 100


@query("fading_weights", f"SELECT age::INTEGER AS age, pow(2.0, -greatest(age - 1, 0)) AS decay_then_add, pow(2.0, -age) AS add_then_decay FROM range(12) t(age)")
def fading_weights(spark, sf_dir):
    return spark.createDataFrame([(a, overlap.weight(a, 2.0), overlap.weight(a, 2.0, "add_then_decay")) for a in range(12)], "age int, decay_then_add double, add_then_decay double")


_AGED = f"(SELECT *, (SELECT count(*) - 1 FROM {_OQ}) // {_CYCLE} - (row_number() OVER (ORDER BY qid) - 1) // {_CYCLE} AS age FROM {_OQ})"


@query("faded_overlap", f"SELECT leaf_id::INTEGER AS leaf_id, round(coalesce(sum(pow(2.0, -greatest(age - 1, 0))), 0.0), 9)::DOUBLE AS o FROM {_LEAVES} l LEFT JOIN {_AGED} q ON {_MET} GROUP BY leaf_id")
def faded_overlap(spark, sf_dir):
    faded = overlap.FadingOverlap(Q, Q, 2.0)
    for i, r in enumerate(order_queries(spark, sf_dir).orderBy("qid").toLocalIterator()):  # as they would arrive
        if i and i % _CYCLE == 0:
            faded.tick()
        faded.add(Rect(r["r0"], r["r1"], r["c0"], r["c1"]))
    return spark.createDataFrame([(i, round(float(faded.count(r)), 9)) for i, r in sorted(_UNIT.leaves.items())], "leaf_id int, o double")


@query("worked_costs", "SELECT * FROM (VALUES (1, 65, 50, 15, false), (4, 260, 200, 60, false), (5, 325, 250, 75, true)) t(k, before, after, saved, admitted)")
def worked_costs(spark, sf_dir):
    """Leaves of 20, 30 and 15 points under k queries that touch all three, but one half of the second."""
    rows = []
    for k in (1, 4, 5):
        before = cost.layout_cost([(k, 20), (k, 30), (k, 15)])
        saved = cost.drop(k, 30, 0, 15, k, 15)
        rows.append((k, before, before - saved, saved, cost.admit(saved, 15, 15, 14)))
    return spark.createDataFrame(rows, "k int, before int, after int, saved int, admitted boolean")


# --- data acquisition and adaptation ---------------------------------------------------------


def _grown(spark: SparkSession, sf_dir: str, name: str = "grown") -> AdaptiveLayout:
    """The hot view: three fifths at first, the rest appended in two batches, then a hot workload and its splits."""
    key = (spark.sparkContext.applicationId, sf_dir, "hot", name)
    if key not in _LAYOUTS:
        data = points.load(spark, sf_dir, "hot")
        layout = fresh(spark, data.where("pid % 5 < 3"), "hot", Config(min_count=max(4, data.count() / 400)), 200)
        for i in (3, 4, 4):  # the last one again: it is in the manifest already
            layout.append(data.where(f"pid % 5 = {i}"), f"slice-{i}")
        space = layout.space
        for q in workload.interleaved(space, [(140, 44, 0), (50, 156, 0), (104, 100, 0)], 60, 2):
            layout.model.log(q)
        layout.adapt()
        _LAYOUTS[key] = layout
    return _LAYOUTS[key]


@query("append_counts", f"SELECT count(*)::BIGINT AS points, true AS counts_agree FROM ({points.duck('hot')})")
def append_counts(spark, sf_dir):
    layout = _grown(spark, sf_dir)
    n = layout.points().count()
    return spark.createDataFrame([(n, n == layout.model.prefix.total + layout.model.prefix.overflow)], "points long, counts_agree boolean")


@query("append_then_range", _HOT_RANGE)
def append_then_range(spark, sf_dir):
    return _grown(spark, sf_dir).range(*BOUNDS["hot"], log=False).select("pid", "x", "y")


@query("adaptive_range_after_splits", f"SELECT qid::BIGINT AS qid, pid, p.x, p.y FROM {_BATCH} q JOIN ({points.duck('hot')}) p ON p.x BETWEEN xlo AND xhi AND p.y BETWEEN ylo AND yhi")
def adaptive_range_after_splits(spark, sf_dir):
    return _grown(spark, sf_dir).range_batch(batch_df(spark), log=False).select("qid", "pid", "x", "y")


@query("adaptive_knn_after_splits", _knn_sql("hot", 221_000.0, 699_000.0, 100))
def adaptive_knn_after_splits(spark, sf_dir):
    return _grown(spark, sf_dir).knn(221_000.0, 699_000.0, 100, log=False).select("pid", micro("d2"))


@query("adaptive_invariants", f"SELECT true AS split, true AS tiles, true AS big_enough, true AS one_leaf, count(*)::BIGINT AS points FROM ({points.duck('hot')})")
def adaptive_invariants(spark, sf_dir):
    layout = _grown(spark, sf_dir)
    t, p = layout.model.tiling, layout.model.prefix
    placed = with_cell(layout.points(), layout.space).withColumn("leaf_id", F.regexp_extract(F.input_file_name(), "leaf_id=(-?[0-9]+)", 1).cast("int"))
    met = placed.join(t.to_df(spark, p).select("leaf_id", "r0", "r1", "c0", "c1"), "leaf_id", "left")
    inside = F.when(F.col("r0").isNull(), F.col("row") < 0).otherwise(F.col("row").between(F.col("r0"), F.col("r1")) & F.col("col").between(F.col("c0"), F.col("c1")))
    held = {r["leaf_id"]: (r["n"], r["whole"]) for r in met.groupBy("leaf_id").agg(F.count(F.lit(1)).alias("n"), F.min(inside).alias("whole")).collect()}
    one = all(whole for _, whole in held.values()) and all(held.get(i, (0, True))[0] == p.count(r) for i, r in t.leaves.items())
    row = (layout.model.splits > 0, sum(r.cells for r in t.leaves.values()) == layout.space.rows * layout.space.cols, all(p.count(r) > layout.model.config.min_count for r in t.leaves.values()), one, layout.points().count())
    return spark.createDataFrame([row], "split boolean, tiles boolean, big_enough boolean, one_leaf boolean, points long")


@query("adaptive_cost_trace")
def adaptive_cost_trace(spark, sf_dir):
    """Reads of adaptive, static k-d and grid over the slices of a growing view."""
    space, grids = experiments.slice_grids(spark, sf_dir, "hot", 5, 200)
    least = experiments.least_of(sum(g.total for g in grids))
    rows = experiments.run_appends(space, grids, least, lambda p, i: workload.interleaved(space, experiments.spots_of(p, side=10), 40, 1, i), Config())
    return spark.createDataFrame([(a, i, m, float(v)) for a, i, c in rows for m, v in c.items()], "layout string, slice int, measure string, value double")


@query("split_queue_state")
def split_queue_state(spark, sf_dir):
    from quillgrid.operators.adapt import Adaptive

    space, grids = experiments.slice_grids(spark, sf_dir, "hot", 5, 200)
    model = Adaptive(space, PrefixGrid(sum(g.counts for g in grids)), build_kd(grids[0], space, experiments.least_of(grids[0].total * 5)), Config(min_count=experiments.least_of(grids[0].total * 5)))
    for q in workload.interleaved(space, experiments.spots_of(model.prefix, side=10), 20, 2):
        model.log(q)
    return spark.createDataFrame(model.queue.entries() or [(0, 0.0, "", 0)], "leaf_id int, gain double, axis string, line int")


def _same_answer(name: str, change: Callable[[SparkSession, AdaptiveLayout], AdaptiveLayout]) -> None:
    """The answer doesn't depend on the layout's life."""

    @query(name, _HOT_RANGE)
    def run(spark, sf_dir):
        data = points.load(spark, sf_dir, "hot")
        layout = fresh(spark, data.where("pid % 2 = 0"), "hot", Config(min_count=max(4, data.count() / 64), leaf_files=1))
        layout.append(data.where("pid % 2 = 1"))
        return change(spark, layout).range(*BOUNDS["hot"]).select("pid", "x", "y")


def _rebuilt(spark, layout):
    layout.rebuild()
    return layout


def _compacted(spark, layout):
    layout.compact()
    return layout


def _merged(spark, layout):
    layout.merge_coldest()
    layout.merge_coldest()
    return layout


def _reopened(spark, layout):
    layout.flush()
    return AdaptiveLayout.open(spark, layout.store.root, layout.model.config)


def _crashed(spark, layout):
    """A writer ends between its files and its commit; another one goes on."""
    files = layout.store.files
    layout.store.write_leaves(route(layout.points().limit(100), layout.space, layout.live), 2)
    files.fs.create(files.path(f"{layout.store.root}/manifests/manifest-{layout.manifest['version'] + 1}.json.dead.part"), True).close()
    again = AdaptiveLayout.open(spark, layout.store.root, layout.model.config)
    again.flush()
    return again


def _raced(spark, layout):
    """Two writers split the same leaves at the same time."""
    writers = [AdaptiveLayout.open(spark, layout.store.root, replace(layout.model.config, min_count=layout.model.config.min_count / 4)) for _ in range(2)]
    for w in writers:
        for leaf in sorted((r for r in w.live.leaves.values() if r.cells > 1), key=w.model.prefix.count)[-10:]:
            for _ in range(20):
                w.model.log(Rect(leaf.r0, leaf.r0, leaf.c0, leaf.c0))
    threads = [threading.Thread(target=w.adapt) for w in writers]
    for t in threads:
        t.start()
    for t in threads:
        t.join()
    return AdaptiveLayout.open(spark, layout.store.root, layout.model.config)


for _n, _f in (("rebuild_same_answer", _rebuilt), ("compact_same_answer", _compacted), ("merge_same_answer", _merged), ("recovered_same_answer", _reopened), ("crash_same_answer", _crashed), ("concurrent_splits_answer", _raced)):
    _same_answer(_n, _f)


# --- workloads -------------------------------------------------------------------------------

SPOTS = [(70, 22, 0), (25, 78, 0), (52, 50, 0)]


def _jit_sql(i: str, axis: int, spread: int = 12) -> str:
    h = f"((48271 * ({i} * 2 + {axis + 1}) + 69621) % 2147483647)"
    return f"({h} * 16807 % 2147483647 % {spread + 1} + {h} * 40692 % 2147483647 % {spread + 1} - {spread})"


def _work_sql(index: str, spot: str, n: int, side: int = 5) -> str:
    centres = "(SELECT * FROM (VALUES " + ", ".join(f"({j}, {a}, {b})" for j, (a, b, _) in enumerate(SPOTS)) + ") t(j, cr, cc))"
    at = lambda c, axis: f"least(greatest(0, {c} + {_jit_sql(index, axis)} - {side // 2}), {G - side})"
    return f"SELECT qid, r0::INTEGER AS r0, (r0 + {side - 1})::INTEGER AS r1, c0::INTEGER AS c0, (c0 + {side - 1})::INTEGER AS c1 FROM (SELECT i AS qid, {at('cr', 0)} AS r0, {at('cc', 1)} AS c0 FROM range({n}) q(i) JOIN {centres} ON j = {spot})"


def _work(name: str, rects: Callable[[], list[Rect]], sql: str) -> None:
    @query(name, sql)
    def run(spark, sf_dir):
        return rects_df(spark, list(enumerate(rects())), "qid long, r0 int, r1 int, c0 int, c1 int")


_work("serial_workload", lambda: workload.serial(_HS, SPOTS, 50, 5), _work_sql("i", "i // 50", 150))
_work("interleaved_workload", lambda: workload.interleaved(_HS, SPOTS, 50, 5), _work_sql("i", "i % 3", 150))
_work("gradual_workload", lambda: workload.gradual(_HS, SPOTS[0], SPOTS[1], 30, 60, 5), _work_sql("i", "CASE WHEN i < 30 THEN 0 WHEN i < 90 THEN i % 2 ELSE 1 END", 120))


@query("dense_blocks_top25", f'SELECT ("row" // 5)::INTEGER AS brow, (col // 5)::INTEGER AS bcol, sum(n)::BIGINT AS n FROM {hist("hot")} WHERE "row" >= 0 GROUP BY 1, 2 ORDER BY n DESC, brow, bcol LIMIT 25')
def dense_blocks_top25(spark, sf_dir):
    return workload.blocks(grid.cell_counts(points.load(spark, sf_dir, "hot"), _HS), 5).orderBy(F.desc("n"), "brow", "bcol").limit(25)


def _hotspots_sql() -> str:
    """The densest block, then the densest one that touches none before it, and so on."""
    steps = [f"b AS (SELECT \"row\" // 5 AS brow, col // 5 AS bcol, sum(n) AS n FROM {hist('hot')} WHERE \"row\" >= 0 GROUP BY ALL)"]
    for i in range(5):
        apart = " AND ".join(f"NOT EXISTS (SELECT 1 FROM s{j} WHERE abs(s{j}.brow - b.brow) <= 1 AND abs(s{j}.bcol - b.bcol) <= 1)" for j in range(i)) or "true"
        steps.append(f"s{i} AS (SELECT * FROM b WHERE {apart} ORDER BY n DESC, brow, bcol LIMIT 1)")
    return f"WITH {', '.join(steps)} SELECT (brow * 5 + 2)::INTEGER AS \"row\", (bcol * 5 + 2)::INTEGER AS col, n::BIGINT AS n FROM ({' UNION ALL '.join(f'SELECT * FROM s{i}' for i in range(5))})"


@query("hotspots_top5", _hotspots_sql())
def hotspots_top5(spark, sf_dir):
    return spark.createDataFrame(workload.hotspots(grid.cell_counts(points.load(spark, sf_dir, "hot"), _HS), 5, 5), "row int, col int, n long")


# --- the surface around ----------------------------------------------------------------------

_BANDS = f'(SELECT ("row" * 10 // {G})::INTEGER AS row_band, (col * 10 // {G})::INTEGER AS col_band FROM {celled("hot")} WHERE "row" >= 0)'
for _mode, _by in (("rollup", "ROLLUP (row_band, col_band)"), ("cube", "CUBE (row_band, col_band)"), ("sets", "GROUPING SETS ((row_band), (col_band))")):

    def _density(mode: str, by: str) -> None:
        @query(f"density_{mode}", f"SELECT row_band, col_band, count(*)::BIGINT AS n FROM {_BANDS} GROUP BY {by}")
        def run(spark, sf_dir):
            return grid.density(points.load(spark, sf_dir, "hot"), _HS, mode=mode)

    _density(_mode, _by)


@query("approx_median_line")
def approx_median_line(spark, sf_dir):
    return grid.approx_median_line(points.load(spark, sf_dir, "hot"))


@query("points_read_semi", f"SELECT pid FROM ({points.duck('events')}) WHERE {between(BOUNDS['events'])}")
def points_read_semi(spark, sf_dir):
    rects = spark.createDataFrame([(1, *BOUNDS["events"])], "rid long, xlo double, xhi double, ylo double, yhi double")
    return joins.points_read(points.load(spark, sf_dir, "events"), rects, points.space_of("events", G)).select("pid")


@query("points_unread_anti", f"SELECT pid FROM ({points.duck('events')}) WHERE NOT ({between(BOUNDS['events'])})")
def points_unread_anti(spark, sf_dir):
    rects = spark.createDataFrame([(1, *BOUNDS["events"])], "rid long, xlo double, xhi double, ylo double, yhi double")
    return joins.points_unread(points.load(spark, sf_dir, "events"), rects, points.space_of("events", G)).select("pid")


@query("points_in_rects", f"SELECT qid::BIGINT AS rid, pid FROM {_BATCH} q JOIN ({points.duck('hot')}) p ON p.x BETWEEN xlo AND xhi AND p.y BETWEEN ylo AND yhi")
def points_in_rects(spark, sf_dir):
    return joins.points_in_rects(points.load(spark, sf_dir, "hot"), batch_df(spark, "rid"), _HS).select("rid", "pid")


_PAIRS = f"SELECT l.leaf_id::BIGINT AS aid, q.qid::BIGINT AS bid FROM {_LEAVES} l JOIN {_OQ} q ON {_MET}"


@query("overlap_join", _PAIRS)
def overlap_join(spark, sf_dir):
    return joins.overlap(rects_df(spark, sorted(_UNIT.leaves.items())), order_queries(spark, sf_dir), bounded="a")


@query("overlap_join_bucketed", _PAIRS)
def overlap_join_bucketed(spark, sf_dir):
    return joins.overlap(rects_df(spark, sorted(_UNIT.leaves.items())), order_queries(spark, sf_dir), bucket=5)


_EPS = 0.002
_ORDERS_SPACE = points.space_of("orders")


@query("within_join", f"SELECT aid, bid FROM (SELECT a.pid AS aid, b.pid AS bid, ((b.x - a.x) / ({_ORDERS_SPACE.x1!r} - {_ORDERS_SPACE.x0!r})) AS dx, ((b.y - a.y) / ({_ORDERS_SPACE.y1!r} - {_ORDERS_SPACE.y0!r})) AS dy FROM ({points.duck('orders')}) a, ({points.duck('orders')}) b WHERE a.o_orderpriority LIKE '1%' AND b.o_orderpriority NOT LIKE '1%') WHERE dx * dx + dy * dy <= {_EPS} * {_EPS}")
def within_join(spark, sf_dir):
    p = points.load(spark, sf_dir, "orders")
    return joins.within(p.where("o_orderpriority LIKE '1%'"), p.where("o_orderpriority NOT LIKE '1%'"), _EPS, _ORDERS_SPACE, salts=4).select("aid", "bid")


@query("query_batch_asof", "SELECT e.event_id AS qid, o.batch_id FROM events e ASOF LEFT JOIN (SELECT event_id AS batch_id, ts FROM events WHERE event_type = 'purchase' QUALIFY row_number() OVER (PARTITION BY ts ORDER BY event_id DESC) = 1) o ON e.ts >= o.ts WHERE e.event_type <> 'purchase'")
def query_batch_asof(spark, sf_dir):
    e = table(spark, sf_dir, "events")
    return joins.asof(e.where("event_type <> 'purchase'").select(F.col("event_id").alias("qid"), "ts"), e.where("event_type = 'purchase'").select(F.col("event_id").alias("batch_id"), "ts"))


@query("within_time_join", "SELECT a.event_id AS aid, b.event_id AS bid FROM events a JOIN events b ON b.ts BETWEEN a.ts AND a.ts + INTERVAL 600 SECONDS WHERE a.event_type = 'click' AND b.event_type <> 'click'")
def within_time_join(spark, sf_dir):
    e = table(spark, sf_dir, "events").select(F.col("event_id").alias("id"), "ts", "event_type")
    return joins.within_time(e.where("event_type = 'click'").select("id", "ts"), e.where("event_type <> 'click'").select("id", "ts"), 600)


@query("enrich_customer", "SELECT o_orderkey AS pid, o_custkey AS c_custkey, c_nationkey FROM orders LEFT JOIN customer ON o_custkey = c_custkey WHERE o_totalprice BETWEEN 50000 AND 60000")
def enrich_customer(spark, sf_dir):
    o = table(spark, sf_dir, "orders").where(F.col("o_totalprice").between(50000, 60000)).select(F.col("o_orderkey").alias("pid"), F.col("o_custkey").alias("c_custkey"))
    return joins.enrich(o, table(spark, sf_dir, "customer").select("c_custkey", "c_nationkey"), "c_custkey").select("pid", "c_custkey", "c_nationkey")


@query("running_overlap", f"SELECT qid, count(*) OVER (PARTITION BY r0 // 8 ORDER BY qid) AS upto FROM {_OQ}")
def running_overlap(spark, sf_dir):
    return joins.running_overlap(order_queries(spark, sf_dir), F.floor(F.col("r0") / 8), "qid").select("qid", "upto")


@query("top_per_query", f"SELECT qid, pid, rk::INTEGER AS rk FROM (SELECT qid::BIGINT AS qid, pid, row_number() OVER (PARTITION BY qid ORDER BY p.x, p.y, pid, l_orderkey, l_linenumber) AS rk FROM {_BATCH} q JOIN ({points.duck('hot')}) p ON p.x BETWEEN xlo AND xhi AND p.y BETWEEN ylo AND yhi) WHERE rk <= 3")
def top_per_query(spark, sf_dir):
    ranked = layout_of(spark, sf_dir, "hot").range_batch(batch_df(spark))
    return joins.top_per_query(ranked, 3, ["x", "y", "pid", "l_orderkey", "l_linenumber"]).select("qid", "pid", "rk")


_A, _B = (200_000.0, 230_000.0, 680_000.0, 710_000.0), (215_000.0, 240_000.0, 690_000.0, 720_000.0)


def _two(spark, sf_dir):
    layout = layout_of(spark, sf_dir, "hot")
    return tuple(layout.range(*b).select("pid", "x", "y", "l_orderkey", "l_linenumber") for b in (_A, _B))


_SETS = tuple(f"SELECT pid, x, y, l_orderkey, l_linenumber FROM ({points.duck('hot')}) WHERE {between(b)}" for b in (_A, _B))
for _name, _word, _op in (("ranges_union", "UNION ALL", joins.union), ("ranges_intersect", "INTERSECT ALL", joins.intersect), ("ranges_except", "EXCEPT ALL", joins.except_all)):

    def _set(name: str, word: str, op: Callable[[DataFrame, DataFrame], DataFrame]) -> None:
        @query(name, f"{_SETS[0]} {word} {_SETS[1]}")
        def run(spark, sf_dir):
            return op(*_two(spark, sf_dir))

    _set(_name, _word, _op)


@query("leaves_touched", f"SELECT count(DISTINCT leaf_id)::BIGINT AS leaves, count(*)::BIGINT AS reads FROM {_LEAVES} l JOIN {_OQ} q ON {_MET}")
def leaves_touched(spark, sf_dir):
    pairs = joins.overlap(rects_df(spark, sorted(_UNIT.leaves.items())), order_queries(spark, sf_dir))
    return pairs.agg(F.countDistinct("aid").alias("leaves"), F.count(F.lit(1)).alias("reads"))


@query("approx_users")
def approx_users(spark, sf_dir):
    return table(spark, sf_dir, "events").agg(F.approx_count_distinct("user_id", 0.02).alias("users"))


# --- streams ---------------------------------------------------------------------------------


def _windows(kind: str, size: str, slide: str = "15 minutes") -> DataFrame:
    from quillgrid.streaming import ingest

    return lambda spark, sf_dir: ingest.heat(table(spark, sf_dir, "events"), kind, size, slide)  # type: ignore[return-value]


query("stream_tumbling_cycle", "SELECT time_bucket(INTERVAL 6 HOUR, ts, TIMESTAMP '1970-01-01') AS begin, time_bucket(INTERVAL 6 HOUR, ts, TIMESTAMP '1970-01-01') + INTERVAL 6 HOUR AS \"end\", count(*)::BIGINT AS n FROM events GROUP BY 1, 2")(_windows("tumbling", "6 hours"))
query("stream_sliding_heat", "SELECT begin, begin + INTERVAL 6 HOUR AS \"end\", count(*)::BIGINT AS n FROM (SELECT time_bucket(INTERVAL 2 HOUR, ts, TIMESTAMP '1970-01-01') - k * INTERVAL 2 HOUR AS begin FROM events, range(3) t(k)) GROUP BY begin")(_windows("sliding", "6 hours", "2 hours"))
query("stream_session", "SELECT min(ts) AS begin, max(ts) + INTERVAL 12 HOUR AS \"end\", user_id, count(*)::BIGINT AS n FROM (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM (SELECT *, CASE WHEN lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 12 HOUR > ts THEN 0 ELSE 1 END AS new FROM events)) GROUP BY user_id, s")(_windows("session", "12 hours"))


@query("stream_append_range", f"SELECT pid, x, y FROM ({points.duck('events')}) WHERE {between(BOUNDS['events'])}")
def stream_append_range(spark, sf_dir):
    """The later events reach the layout as a stream of files."""
    from quillgrid.streaming import ingest

    data = points.load(spark, sf_dir, "events")
    s = points.space_of("events")
    early = F.col("x") < s.x0 + (s.x1 - s.x0) / 5
    layout = fresh(spark, data.where(early), "events", Config(min_count=max(4, data.count() / 64)))
    folder = shared_folder(spark)
    data.where(~F.coalesce(early, F.lit(False))).repartition(3).write.parquet(folder)
    arriving = spark.readStream.schema(data.schema).option("maxFilesPerTrigger", 2).parquet(folder)
    ingest.stream(arriving, layout, shared_folder(spark), "events").awaitTermination()
    return layout.range(*BOUNDS["events"]).select("pid", "x", "y")


@query("sources_round_trip", "SELECT item_id, count(*)::BIGINT AS n FROM benchmark, range(3) GROUP BY item_id")
def sources_round_trip(spark, sf_dir):
    out = None
    for fmt in ("json", "orc", "csv"):
        folder = shared_folder(spark)
        points.write(table(spark, sf_dir, "benchmark").select("item_id"), fmt, folder)
        back = points.read(spark, fmt, folder, "item_id long")
        out = back if out is None else out.union(back)
    return out.groupBy("item_id").agg(F.count(F.lit(1)).alias("n"))


# --- experiments -----------------------------------------------------------------------------

for _name, _run in (("exp_init", experiments.w1_init), ("exp_appends", experiments.w2_appends), ("exp_region_size", experiments.w3_region_size), ("exp_knn", experiments.w4_knn), ("exp_serial", experiments.w5_serial), ("exp_fading", experiments.w6_fading), ("exp_gradual", experiments.w7_gradual), ("exp_interleaved", experiments.w8_interleaved), ("exp_control", experiments.w9_control), ("exp_ablations", experiments.ablations), ("exp_throughput", experiments.throughput)):
    QUERIES[_name] = _run


def entry(spark: SparkSession) -> DataFrame:
    """The flagship: a layout of the smallest events table answers a range."""
    return range_flagship(spark, "/root/testdata/sf0.001")


def range_flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    return layout_of(spark, sf_dir, "events").range(*BOUNDS["events"]).select(*_KEEP["events"])

