"""Point views on the given tables, in Spark and in the SQL that oracles use.

Every view has pid long, x double, y double, then its payload. ``hot`` is a mixture of five
hotspots over a uniform background, made of integer hashes of order lines, the same in any engine.
"""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import DataFrame, SparkSession

from quillgrid.functions.space import Space
from quillgrid.session import table

#: Multipliers of the hot view's hashes, its hotspots' centres and scales (micro-cells), and their cumulative shares in percent (fixed values).
PRIME = 2147483647
HASH = (7919, 104729, 1299709, 15485863, 32452843, 49979687)
REHASH = (48271, 69621, 39373, 16807, 40692, 3791)
CENTRES = ((220_000, 700_000), (780_000, 250_000), (500_000, 520_000), (850_000, 820_000), (150_000, 160_000))
SCALES = (20, 25, 30, 35, 40)
SHARES = (30, 50, 65, 75, 83)


@dataclass(frozen=True)
class View:
    """A view's table, space, and the SELECT lists for Spark and DuckDB."""

    source: str
    space: Space
    spark_sql: str
    duck_sql: str


def _hot(once: str = "{}") -> str:
    """once: how to keep an expression from being worked out again wherever it is used (Spark: by a generator of one row)."""
    cast = "bigint"
    terms = ("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", f"CAST(l_quantity AS {cast})", f"CAST(floor(l_extendedprice * 100 + 0.5) AS {cast})")
    h = " + ".join(f"CAST({m} AS {cast}) * {t}" for m, t in zip(HASH, terms, strict=True))
    hashed = f"SELECT l_orderkey, l_linenumber, l_returnflag, {once.format(f'({h}) % {PRIME}')} AS h FROM {{source}}"
    parts = ", ".join(f"(h * {m}) % {PRIME} AS r{i}" for i, m in enumerate(REHASH, 1))
    spot = "CASE " + " ".join(f"WHEN h % 100 < {s} THEN {i}" for i, s in enumerate(SHARES)) + " ELSE -1 END AS spot"
    pick = lambda values: "CASE spot " + " ".join(f"WHEN {i} THEN {v}" for i, v in enumerate(values)) + " ELSE 0 END"
    places = f"{pick(c[0] for c in CENTRES)} AS cx, {pick(c[1] for c in CENTRES)} AS cy, {pick(SCALES)} AS scale"
    at = lambda c, a: f"CAST(CASE WHEN spot < 0 THEN r{a} % 1000000 ELSE {c} + scale * (r{a} % 1001 + r{a + 1} % 1001 + r{a + 2} % 1001 - 1500) END AS DOUBLE)"
    inner = f"SELECT *, {places} FROM (SELECT *, {parts}, {spot} FROM ({hashed}))"
    xs = f"SELECT h, l_orderkey, l_linenumber, l_returnflag, cy, scale, spot, r4, r5, r6, {once.format(at('cx', 1))} AS x FROM ({inner})"
    ys = f"SELECT h, l_orderkey, l_linenumber, l_returnflag, x, {once.format(at('cy', 4))} AS y FROM ({xs})"
    return f"SELECT h AS pid, x, y, l_orderkey, l_linenumber, l_returnflag FROM ({ys})"


_DAY0, _DAY1 = 9131.0, 11688.0  # 1995-01-01 and 2002-01-01 as days
_MICROS = 1_704_067_200_000_000.0  # 2024-01-01
_MONTH = 30 * 86_400_000_000.0

VIEWS = {
    "events": View(
        "events", Space(_MICROS, _MICROS + _MONTH, 0.0, 1000.0),
        "SELECT event_id AS pid, CAST(unix_micros(CAST(ts AS timestamp)) AS DOUBLE) AS x, value + 0.0D AS y, user_id, event_type, props FROM {source}",
        "SELECT event_id AS pid, CAST(epoch_us(ts) AS DOUBLE) AS x, value + 0.0 AS y, user_id, event_type, props FROM {source}",
    ),
    "lineitem": View(
        "lineitem", Space(900.0, 105000.0, _DAY0, _DAY1),
        "SELECT l_orderkey AS pid, l_extendedprice AS x, CAST(unix_date(CAST(l_shipdate AS date)) AS DOUBLE) AS y, l_linenumber, l_returnflag, l_quantity FROM {source}",
        "SELECT l_orderkey AS pid, l_extendedprice AS x, CAST(date_diff('day', DATE '1970-01-01', CAST(l_shipdate AS DATE)) AS DOUBLE) AS y, l_linenumber, l_returnflag, l_quantity FROM {source}",
    ),
    "hot": View("lineitem", Space(0.0, 1_000_000.0, 0.0, 1_000_000.0), _hot("explode(array({}))"), _hot()),
    "orders": View(
        "orders", Space(_DAY0, _DAY1, 1000.0, 500000.0),
        "SELECT o_orderkey AS pid, CAST(unix_date(CAST(o_orderdate AS date)) AS DOUBLE) AS x, o_totalprice AS y, o_orderpriority FROM {source}",
        "SELECT o_orderkey AS pid, CAST(date_diff('day', DATE '1970-01-01', CAST(o_orderdate AS DATE)) AS DOUBLE) AS x, o_totalprice AS y, o_orderpriority FROM {source}",
    ),
    "emb": View(
        "embeddings", Space(-1.0, 1.0, -1.0, 1.0, 100, 100),
        "SELECT vec_id AS pid, CAST(embedding[0] AS DOUBLE) AS x, CAST(embedding[1] AS DOUBLE) AS y, label FROM {source}",
        "SELECT vec_id AS pid, CAST(embedding[1] AS DOUBLE) AS x, CAST(embedding[2] AS DOUBLE) AS y, label FROM {source}",
    ),
    "docs": View(
        "documents", Space(0.0, 131072.0, 0.0, 20480.0, 128, 128),
        "SELECT doc_id AS pid, CAST(n_chars AS DOUBLE) AS x, CAST(length(text) - length(replace(text, ' ', '')) AS DOUBLE) AS y, lang, text FROM {source}",
        "SELECT doc_id AS pid, CAST(n_chars AS DOUBLE) AS x, CAST(length(text) - length(replace(text, ' ', '')) AS DOUBLE) AS y, lang, text FROM {source}",
    ),
}


def space_of(view: str, cells: int | None = None) -> Space:
    """A view's space, with a grid of cells by cells if given."""
    space = VIEWS[view].space
    return replace(space, rows=cells, cols=cells) if cells else space


def load(spark: SparkSession, sf_dir: str, view: str) -> DataFrame:
    """A view as a DataFrame."""
    return spark.sql(VIEWS[view].spark_sql.format(source="{points}"), points=table(spark, sf_dir, VIEWS[view].source))


def duck(view: str) -> str:
    """A view as DuckDB SQL."""
    return VIEWS[view].duck_sql.format(source=VIEWS[view].source)


def read(spark: SparkSession, fmt: str, path: str, schema: str | None = None, **options) -> DataFrame:
    """Any of Spark's file formats."""
    reader = spark.read.format(fmt).options(**options)
    return (reader.schema(schema) if schema else reader).load(path)


def write(df: DataFrame, fmt: str, path: str, **options) -> None:
    df.write.format(fmt).options(**options).save(path)
