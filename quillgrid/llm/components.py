"""Distributed building blocks for operators on pairs: connected components, runs of rows with one key in a task, and a filter of bounded size."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from quillgrid.llm.textcore import unused
from quillgrid.session import materialize


class Forest:
    """Union-find whose roots are the least members."""

    def __init__(self) -> None:
        self.up: dict = {}

    def find(self, x):
        up = self.up
        root = x
        while (nxt := up.get(root, root)) != root:
            root = nxt
        while x != root:
            up[x], x = root, up.get(x, x)
        return root

    def join(self, a, b) -> None:
        a, b = self.find(a), self.find(b)
        if a != b:
            a, b = min(a, b), max(a, b)
            self.up[b] = a
        self.up.setdefault(a, a)

    def edges(self) -> list[tuple]:
        """(member, root) of all members but roots."""
        return [(x, r) for x in list(self.up) if (r := self.find(x)) != x]

    def members(self) -> list[tuple]:
        """(member, root) of all members."""
        return [(x, self.find(x)) for x in list(self.up)]


def spanning(edges: DataFrame, most: int = 200_000) -> DataFrame:
    """a, b: for each task's edges a forest that connects the same nodes, so one edge for each node of a task at most; a task holds ``most`` nodes at a time."""
    kind = edges.schema["a"].dataType.simpleString()

    def run(batches):
        forest = Forest()
        for batch in batches:
            for a, b in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                forest.join(a, b)
            if len(forest.up) > most:
                yield from _rows(forest.edges(), batch.schema)
                forest = Forest()
        if forest.up:
            yield from _rows(forest.edges(), batch.schema)

    return edges.select("a", "b").mapInArrow(run, f"a {kind}, b {kind}")


def _rows(rows: list[tuple], schema: pa.Schema) -> Iterator[pa.RecordBatch]:
    for at in range(0, len(rows), 10_000):
        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows[at : at + 10_000], strict=True), schema.types, strict=True)], names=schema.names)


def components(edges: DataFrame, a: str = "a", b: str = "b", most: int = 200_000) -> DataFrame:
    """node, root (the least node that it is connected with), for all nodes of the edges.

    Tasks first replace their edges by spanning forests. While more than ``most`` edges are left, a
    round maps each node to its least neighbour, if that is less than itself, and edges to the
    nodes' images; every component loses half its nodes at least. What is left, a table of bounded
    size, is joined in one task. Rounds are written to the shared folder.
    """
    edges = materialize(spanning(edges.select(F.col(a).alias("a"), F.col(b).alias("b")).where("a != b")))
    kind = edges.schema["a"].dataType.simpleString()
    all_, levels = edges, []
    while edges.count() > most:
        both = edges.union(edges.select("b", "a"))
        least = materialize(both.groupBy(F.col("a").alias("x")).agg(F.min("b").alias("y")).where("y < x"))
        levels.append(least)
        left = edges.join(least, edges["a"] == least["x"], "left").select(F.coalesce("y", "a").alias("a"), "b")
        moved = left.join(least, left["b"] == least["x"], "left").select("a", F.coalesce("y", "b").alias("b"))
        edges = materialize(spanning(moved.where("a != b").distinct()))

    def finish(batches):
        forest, schema = Forest(), None
        for batch in batches:
            schema = batch.schema
            for x, y in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                forest.join(x, y)
        if schema:
            yield from _rows(forest.members(), pa.schema([("node", schema.types[0]), ("root", schema.types[0])]))

    last = materialize(edges.repartition(1).mapInArrow(finish, f"node {kind}, root {kind}"))
    if not levels:
        return last
    labels = all_.select(F.col("a").alias("node")).union(all_.select("b")).distinct().withColumn("root", F.col("node"))
    for step in [*levels, last.toDF("x", "y")]:
        labels = labels.join(step, labels["root"] == step["x"], "left").select("node", F.coalesce("y", "root").alias("root"))
    return materialize(labels)


def sieve(rows: DataFrame, column: str, keys: DataFrame, key: str, bits: int = 24) -> DataFrame:
    """rows with a boolean _hit, which is true for all rows whose column is a value of keys' key, and for few others.

    A Bloom filter with one hash, as a table of at most 2 ** bits / 64 words that is broadcast: its
    size is bounded whatever the data. The more keys, the more other rows pass; results that join
    the passing rows with keys are the same. Nulls are values.
    """
    place, at, word, held = (unused(n, rows) for n in ("_place", "_at", "_word", "_bits"))
    places = F.pmod(F.xxhash64(key), F.lit(1 << bits))
    words = keys.select(places.alias("p")).groupBy(F.shiftright("p", 6).alias(word)).agg(F.bit_or(F.expr("shiftleft(1L, cast(p & 63 as int))")).alias(held))
    placed = rows.withColumn(place, F.pmod(F.xxhash64(F.col(f"`{column}`")), F.lit(1 << bits))).withColumn(at, F.shiftright(place, 6))
    met = placed.join(F.broadcast(words), F.col(at) == F.col(word), "left")
    return met.withColumn("_hit", F.coalesce(F.expr(f"shiftright({held}, cast({place} & 63 as int)) & 1") == 1, F.lit(False))).drop(place, at, word, held)


def runs(batches: Iterator[pa.RecordBatch], n_keys: int, most: int | None = None) -> Iterator[pa.Table]:
    """Tables of neighbouring rows that agree in the first n_keys columns; a run may span batches. With ``most``, a longer run comes in several tables of about so many rows."""
    held: list[pa.RecordBatch] = []
    last, size = None, 0
    for batch in batches:
        if not batch.num_rows:
            continue
        edge = np.zeros(batch.num_rows, bool)
        for c in batch.columns[:n_keys]:
            code = c.dictionary_encode().indices.to_numpy() if not pa.types.is_integer(c.type) else c.to_numpy()
            edge[1:] |= code[1:] != code[:-1]
        cuts = [0, *np.flatnonzero(edge).tolist(), batch.num_rows]
        first = tuple(c[0].as_py() for c in batch.columns[:n_keys])
        if held and (first != last or most and size >= most):
            yield pa.Table.from_batches(held)
            held, size = [], 0
        for i in range(len(cuts) - 1):
            if i:
                yield pa.Table.from_batches(held)
                held, size = [], 0
            held.append(batch.slice(cuts[i], cuts[i + 1] - cuts[i]))
            size += cuts[i + 1] - cuts[i]
        last = tuple(c[batch.num_rows - 1].as_py() for c in batch.columns[:n_keys])
    if held:
        yield pa.Table.from_batches(held)


def whole_runs(batches: Iterator[pa.RecordBatch], n_keys: int, most: int) -> Iterator[pa.Table]:
    """Tables of whole runs of rows that agree in the first n_keys columns (of integers), many runs in a table. A run of over ``most`` rows comes in several tables, each of which it fills or ends at."""
    held: list[pa.RecordBatch] = []
    last = None
    for batch in batches:
        if not batch.num_rows:
            continue
        keys = [c.to_numpy() for c in batch.columns[:n_keys]]
        edge = np.zeros(batch.num_rows, bool)
        edge[0] = last is not None and last != [k[0] for k in keys]
        for k in keys:
            edge[1:] |= k[1:] != k[:-1]
        last, cuts = [k[-1] for k in keys], np.flatnonzero(edge)
        if len(cuts):
            held.append(batch.slice(0, cuts[-1]))
            if sum(map(len, held)):
                yield pa.Table.from_batches(held).combine_chunks()
            held = []
        held.append(batch.slice(cuts[-1] if len(cuts) else 0))
        if sum(map(len, held)) >= most:
            yield pa.Table.from_batches(held).combine_chunks()
            held = []
    if sum(map(len, held)):
        yield pa.Table.from_batches(held).combine_chunks()
