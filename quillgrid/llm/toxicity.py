"""Severity of toxic text by cumulative-link ordinal regression.

Features are sparse: words in small letters and their beginnings of 5 to 7 letters, by log(1 + n).
One weight for each feature is shared by all thresholds: P(grade >= k) = 1 / (1 + exp(t_k - w.x)),
t_1 < t_2 < ...; the expected severity is the sum of these over k. Fitting takes a bounded sample
of labelled rows (``per_class`` of each label, those of least hash; classes are weighted back to
their shares) and a bounded number of features; scoring covers whole texts of all rows.

Where labels are only 0 and 1, toxic rows are graded by what the sample shows: 2 if at least as
many of their words are typical for toxic rows as in the median toxic row, else 1.

Null and empty texts have no features. Rows with a null label or text don't teach. Of repeated
labels of one id the highest counts. No labelled rows of both kinds: all severities are 0.
"""

from __future__ import annotations

import re
from collections import Counter
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from quillgrid.llm.textcore import held, release, slices
from quillgrid.session import materialize, ship

_LETTERS = re.compile(r"[^\W\d_]+")
BEGINNINGS = (5, 6, 7)


def features_of(chunk: str) -> list[str]:
    """Features of a run of characters between white space, in small letters; beginnings end with a star."""
    words = _LETTERS.findall(chunk)
    return [*words, *(w[:k] + "*" for w in words for k in BEGINNINGS if len(w) > k)]


@dataclass(frozen=True)
class OrdinalModel:
    """weights by feature; thresholds ascend."""

    weights: dict[str, float]
    thresholds: tuple[float, ...]

    def chances(self, eta: np.ndarray) -> np.ndarray:
        """P(grade >= k), one column for each k from 1."""
        return 1 / (1 + np.exp(np.clip(np.array(self.thresholds)[None, :] - np.asarray(eta)[:, None], -60, 60)))


def fit_ordinal(rows: np.ndarray, cols: np.ndarray, values: np.ndarray, n_features: int, grade: np.ndarray, weight: np.ndarray, ridge: float = 1e-3, steps: int = 400, rate: float = 0.1) -> tuple[np.ndarray, np.ndarray]:
    """Weights and thresholds of least penalised negative log-likelihood; x is sparse (row, column, value).

    Thresholds are a first one and positive distances (as exponents), so they stay in order.
    """
    top = int(grade.max(initial=0))
    weight = weight / weight.sum()
    w = np.zeros(n_features)
    free = np.zeros(max(top, 1))
    m, v = np.zeros(n_features + len(free)), np.zeros(n_features + len(free))
    for step in range(1, steps + 1):
        cut = np.cumsum(np.concatenate([free[:1], np.exp(free[1:])]))
        eta = np.bincount(rows, values * w[cols], len(grade))
        s = 1 / (1 + np.exp(np.clip(cut[None, :] - eta[:, None], -60, 60)))  # P(grade >= k)
        upper = np.where(grade[:, None] == 0, 1.0, np.take_along_axis(np.c_[np.ones(len(eta)), s], grade[:, None], 1))[:, 0]
        lower = np.take_along_axis(np.c_[s, np.zeros(len(eta))], grade[:, None], 1)[:, 0]
        p = np.maximum(upper - lower, 1e-12)
        du, dl = np.where(grade > 0, upper * (1 - upper), 0), lower * (1 - lower)
        g_eta = -weight * (du - dl) / p
        g_cut = np.zeros(len(cut))
        np.add.at(g_cut, np.maximum(grade - 1, 0), np.where(grade > 0, weight * du / p, 0))
        on = grade < top
        np.add.at(g_cut, grade[on], -(weight * dl / p)[on])
        g_free = np.cumsum(g_cut[::-1])[::-1] * np.concatenate([[1.0], np.exp(free[1:])])
        g = np.concatenate([np.bincount(cols, values * g_eta[rows], n_features) + ridge * w, g_free])
        m, v = 0.9 * m + 0.1 * g, 0.999 * v + 0.001 * g * g
        move = rate * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.999**step)) + 1e-8)
        w, free = w - move[:n_features], free - move[n_features:]
    return w, np.cumsum(np.concatenate([free[:1], np.exp(free[1:])]))


def fit(docs: DataFrame, labels: DataFrame, per_class: int = 2000, n_features: int = 4096, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic") -> OrdinalModel:
    """A model of two thresholds from labels 0 and 1; see the module's text for the bounds of the sample."""
    spark = docs.sparkSession
    ship(spark)
    known = labels.where(F.col(label_col).isin(0, 1) & F.col(id_col).isNotNull()).groupBy(F.col(id_col).alias("_id")).agg(F.max(label_col).cast("int").alias("_label"))
    shares = {r["_label"]: r["n"] for r in known.groupBy("_label").agg(F.count(F.lit(1)).alias("n")).collect()}
    if len(shares) < 2:
        return OrdinalModel({}, (60.0, 60.0))
    chosen = [known.where(F.col("_label") == y).orderBy(F.xxhash64("_id"), "_id").limit(per_class) for y in (0, 1)]
    ids = spark.createDataFrame([tuple(r) for part in chosen for r in part.collect()], known.schema)
    texts = docs.select(F.col(id_col).alias("_id"), F.col(text_col).alias("_text")).where("_text IS NOT NULL").join(F.broadcast(ids), "_id").select("_id", "_label", "_text")

    def count(batches):
        for part, found in slices(batches, "_text"):
            names = [Counter(f for chunk in t.lower().split() for f in features_of(chunk)) for t in found]
            yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array([list(n.items()) for n in names], pa.map_(pa.string(), pa.int32()))], names=["_id", "_label", "_n"])

    kind = known.schema["_id"].dataType.simpleString()
    counted = materialize(texts.mapInArrow(count, f"_id {kind}, _label int, _n map<string,int>"))
    totals = {r["_label"]: r["n"] for r in counted.groupBy("_label").agg(F.count(F.lit(1)).alias("n")).collect()}
    if len(totals) < 2:
        return OrdinalModel({}, (60.0, 60.0))
    split = counted.select("_id", "_label", F.explode("_n").alias("_f", "_k"))
    by = split.groupBy("_f").agg(F.sum("_label").alias("pos"), F.sum(1 - F.col("_label")).alias("neg")).where("pos + neg >= 3")
    a, b = F.col("pos") / totals[1], F.col("neg") / totals[0]
    worth = F.pow(a - b, F.lit(2)) / (a + b)
    best = [(r["_f"], r["pos"], r["neg"]) for r in by.orderBy(F.desc(F.round(worth, 12)), "_f").limit(n_features).collect()]
    index = {f: i for i, (f, _, _) in enumerate(best)}
    selected = spark.createDataFrame([(f,) for f in index] or [("",)], "_f string")
    cells = split.join(F.broadcast(selected), "_f").groupBy("_id", "_label").agg(F.collect_list(F.struct("_f", "_k")).alias("x")).orderBy("_id").collect()
    bare = [(r["_id"], r["_label"]) for r in counted.select("_id", "_label").distinct().collect()]
    at = {d: i for i, (d, _) in enumerate(bare)}
    label = np.array([y for _, y in bare])
    rows = np.array([at[r["_id"]] for r in cells for _ in r["x"]], np.int64)
    cols = np.array([index[x["_f"]] for r in cells for x in r["x"]], np.int64)
    n = np.array([x["_k"] for r in cells for x in r["x"]], float)
    typical = np.array([p >= 5 and p / totals[1] > 20 * (q + 0.5) / totals[0] for _, p, q in best], bool)
    hits = np.bincount(rows, n * typical[cols] if len(cols) else None, len(label)) if len(rows) else np.zeros(len(label))
    middle = np.median(hits[label == 1])
    grade = np.where(label == 0, 0, np.where(hits >= max(middle, 1), 2, 1))
    weight = np.where(label == 1, shares[1] / totals[1], shares[0] / totals[0])
    w, cut = fit_ordinal(rows, cols, np.log1p(n), len(best), grade, weight)
    return OrdinalModel({f: float(w[i]) for f, i in index.items() if abs(w[i]) > 1e-4}, tuple(float(c) for c in cut))


class Scorer:
    """Scores texts; memory: what recent chunks hold of the model's features."""

    def __init__(self, model: OrdinalModel, memory: int = 300_000):
        self.model, self.memory = model, memory
        self.index = {f: i for i, f in enumerate(model.weights)}
        self.w = np.array(list(model.weights.values()))
        self.known: dict[str, tuple[int, ...]] = {}

    def forget(self) -> None:
        self.known = {}

    def _chunk(self, chunk: str) -> tuple[int, ...]:
        if len(self.known) >= self.memory:
            self.known.clear()
        found = self.known[chunk] = tuple(self.index[f] for f in features_of(chunk) if f in self.index)
        return found

    def eta(self, text: str | None) -> float:
        known, hits = self.known, []
        for c in (text or "").lower().split():
            f = known.get(c)
            if f is None:
                f = self._chunk(c)
            if f:
                hits += f
        if not hits:
            return 0.0
        where, n = np.unique(hits, return_counts=True)
        return float(np.log1p(n) @ self.w[where])


def score(df: DataFrame, model: OrdinalModel, text_col: str = "text", out_col: str = "toxicity") -> DataFrame:
    """df with a struct column out_col: severity (expected, double), p_toxic (double), grade (most likely, int)."""
    ship(df.sparkSession)
    if out_col in df.columns:
        raise ValueError(f"{out_col} is a column already")
    top = len(model.thresholds)

    def run(batches):
        release()  # of the last task's model
        scorer = held("toxicity", lambda: Scorer(model))
        for part, texts in slices(batches, text_col):
            chance = model.chances(np.array([scorer.eta(t) for t in texts]))
            each = -np.diff(np.c_[np.ones(len(texts)), chance, np.zeros(len(texts))], axis=1)
            out = pa.StructArray.from_arrays([pa.array(chance.sum(1)), pa.array(chance[:, 0]), pa.array(each.argmax(1).astype(np.int32))], names=["severity", "p_toxic", "grade"])
            yield pa.RecordBatch.from_arrays([*part.columns, out], names=[*part.schema.names, out_col])

    assert top
    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in df.schema.fields)
    return df.mapInArrow(run, f"{fields}, `{out_col}` struct<severity: double, p_toxic: double, grade: int>")
