"""Quality rules with adaptive thresholds, by DataFrame functions only.

Each document's features are counted inside its row: words, characters in words, symbols, repeated
lines, and words in repeated windows of eight. Thresholds are not fixed: for each language and
source, a quantile sketch of each feature is kept, and a document fails a rule where its feature
lies beyond an outer fence of its group. The sketch is a histogram over buckets of bounded relative
width, so sketches of parts merge by adding counts and the result doesn't depend on the order.
Thresholds come back to the documents by a join.

Null text has no words; null language or source is a group of its own. A document is one row,
also where ids repeat. Columns other than id, text, language and source are not read.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from quillgrid.session import materialize

#: White space between words, as a class, and the characters that count as symbols (fixed values).
SPACE = r"[\x20\x09-\x0D]+"
SYMBOLS = "[^#*$%&|<>]+"
SPAN = 8

#: Features in thousandths; each rule has an upper fence, ``letters`` also a lower one.
FEATURES = ("letters", "symbols", "lines", "repeats")


def _repeated(words: Column) -> Column:
    """Number of words in windows of eight that occur twice or more."""
    n = F.size(words)
    windows = F.transform(F.sequence(F.lit(1), n - (SPAN - 1)), lambda i: F.struct(F.xxhash64(F.slice(words, i, SPAN)).alias("h"), i.alias("at")))
    ordered = F.sort_array(windows)

    def twins(s: Column) -> Column:
        same = lambda x, i, j: F.coalesce(F.get(s, j)["h"] == x["h"], F.lit(False))
        return F.filter(s, lambda x, i: same(x, i, i + 1) | same(x, i, i - 1))

    def covered(at: Column) -> Column:
        """Words under windows that begin at the sorted places."""
        return F.aggregate(
            at,
            F.struct(F.lit(-SPAN).alias("last"), F.lit(0).alias("n")),
            lambda acc, x: F.struct(x.alias("last"), (acc["n"] + F.least(F.lit(SPAN), x - acc["last"])).alias("n")),
            lambda acc: acc["n"],
        )

    one = lambda value, f: F.element_at(F.transform(F.array(value), f), 1)  # noqa: E731  so that value is computed once
    counted = one(ordered, lambda s: one(twins(s), lambda t: covered(F.array_sort(F.transform(t, lambda x: x["at"])))))
    hashes = F.transform(F.sequence(F.lit(1), n - (SPAN - 1)), lambda i: F.xxhash64(F.slice(words, i, SPAN)))
    distinct = F.size(F.array_distinct(hashes))
    return F.when(n <= SPAN, 0).when(distinct == n - (SPAN - 1), 0).otherwise(counted).cast("long")


def features(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", source_col: str = "source") -> DataFrame:
    """One row per row of docs: id, language, source, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words (long)."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    split = docs.select(
        F.col(id_col), F.col(lang_col).alias("lang"), F.col(source_col).alias("source"), text.alias("_text"),
        F.filter(F.split(text, SPACE), lambda w: w != "").alias("_words"),
        F.filter(F.split(text, "\n"), lambda x: F.length(F.regexp_replace(x, SPACE, "")) > 0).alias("_lines"),
    )
    words, lines = F.col("_words"), F.col("_lines")
    return split.select(
        id_col, "lang", "source",
        F.size(words).cast("long").alias("n_words"),
        F.length(F.array_join(words, "")).cast("long").alias("word_chars"),
        F.length(F.regexp_replace("_text", SYMBOLS, "")).cast("long").alias("n_symbols"),
        (F.size(lines) - F.size(F.array_distinct(lines))).cast("long").alias("n_dup_lines"),
        F.size(lines).cast("long").alias("n_lines"),
        _repeated(words).alias("n_repeat_words"),
    )


def _thousandths(a: Column, b: Column) -> Column:
    return F.floor(1000 * a / F.greatest(b, F.lit(1)))


def _bucket(x: Column) -> Column:
    """Buckets of one value up to 64; from there on, 32 equal ones to each doubling."""
    e = F.greatest(F.length(F.bin(x)) - 6, F.lit(0))
    return F.when(x < 64, x).otherwise(e * 32 + F.floor(x / F.pow(F.lit(2.0), e)))


def _value(bucket: Column) -> Column:
    """The least value of a bucket."""
    e = F.floor((bucket - 32) / 32)
    return F.when(bucket < 64, bucket).otherwise(F.floor((bucket - 32 * e) * F.pow(F.lit(2.0), e)))


def sketch(values: DataFrame, keys: list[str], feature: str, value: str) -> DataFrame:
    """Mergeable quantile sketches: keys, feature, bucket, n. Sketches of parts merge by adding n."""
    return values.groupBy(*keys, feature, _bucket(F.col(value)).cast("long").alias("bucket")).agg(F.count(F.lit(1)).alias("n"))


def quantiles(sketches: DataFrame, keys: list[str], feature: str, at: dict[str, float]) -> DataFrame:
    """Quantiles by name for each key and feature: the least value of the bucket that holds the rank."""
    w = Window.partitionBy(*keys, feature)
    ranked = sketches.withColumn("upto", F.sum("n").over(w.orderBy("bucket").rowsBetween(Window.unboundedPreceding, 0))).withColumn("all", F.sum("n").over(w))
    return ranked.groupBy(*keys, feature).agg(*(_value(F.min(F.when(F.col("upto") >= F.ceil(F.col("all") * F.lit(q)), F.col("bucket")))).cast("long").alias(k) for k, q in at.items()))


def judge(docs: DataFrame, reach: int = 4, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", source_col: str = "source") -> DataFrame:
    """Features of each row, base_failed, and kept.

    Fences lie ``reach`` times the distance of the quartiles beyond them; that distance counts as
    at least a tenth of the upper quartile plus a slack for each feature, so that a group whose
    documents hardly differ rejects none for a small deviation. Groups' sketches hold all their
    documents that pass the base rules.
    """
    found = materialize(features(docs, id_col, text_col, lang_col, source_col))
    base = (F.col("n_words") < 20) | (100 * F.col("n_repeat_words") > 30 * F.col("n_words"))
    measured = found.withColumns({
        "base_failed": base,
        "letters": _thousandths(F.col("word_chars"), F.col("n_words")),
        "symbols": _thousandths(F.col("n_symbols"), F.col("word_chars")),
        "lines": _thousandths(F.col("n_dup_lines"), F.col("n_lines")),
        "repeats": _thousandths(F.col("n_repeat_words"), F.col("n_words")),
    })
    #: The least distance of quartiles that counts, by feature, in thousandths.
    slack = {"letters": 300, "symbols": 15, "lines": 60, "repeats": 60}
    stacked = measured.where(~base).select("lang", "source", F.explode(F.array(*(F.struct(F.lit(f).alias("feature"), F.col(f).alias("x")) for f in FEATURES))).alias("s")).select("lang", "source", "s.feature", "s.x")
    fences = quantiles(sketch(stacked, ["lang", "source"], "feature", "x"), ["lang", "source"], "feature", {"q1": 0.25, "q3": 0.75})
    least = reduce(lambda c, f: c.when(F.col("feature") == f, slack[f]), FEATURES[1:], F.when(F.col("feature") == FEATURES[0], slack[FEATURES[0]]))
    spread = F.greatest(F.col("q3") - F.col("q1"), F.floor(F.col("q3") / 10) + least)
    fences = fences.select("lang", "source", "feature", (F.col("q1") - reach * spread).alias("low"), (F.col("q3") + reach * spread).alias("high"))
    of = lambda f, c: F.max(F.when(F.col("feature") == f, F.col(c))).alias(f"{f}_{c}")
    wide = fences.groupBy("lang", "source").agg(*(of(f, "high") for f in FEATURES), of("letters", "low"))
    wide = wide.select(F.col("lang").alias("_lang"), F.col("source").alias("_source"), *(c for c in wide.columns if c not in ("lang", "source")))
    matched = measured.join(wide, measured["lang"].eqNullSafe(wide["_lang"]) & measured["source"].eqNullSafe(wide["_source"]), "left")
    good = reduce(Column.__and__, (F.col(f) <= F.col(f"{f}_high") for f in FEATURES)) & (F.col("letters") >= F.col("letters_low"))
    kept = ~base & F.coalesce(good, F.lit(True))
    return matched.select(id_col, "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", kept.alias("kept"))
