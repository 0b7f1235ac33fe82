"""Language of text and of its spans.

The script of a word, by ranges of code points, narrows the languages to those written in it. Each
candidate scores a word by the log probability of its byte n-grams (2 to 4 bytes, with the word's
borders), learned by counting and kept in a table of ``n_features`` rows by hash. Over a text's
words, Viterbi finds the labels of highest total score less a penalty for each switch; equal labels
in a row are a span. The text's language is the one with the most letters.

Most texts need no dynamic programme: with g the gain of each word's best other language over the
text's best one, no detour pays if no run of words gains as much as two switches, and no run at the
text's start or end as much as one, the least that such detours cost. Only other texts are solved
word by word, to the same result.

Learning takes a sample of about ``per_language`` texts of each language (those whose hash is under
a threshold from the language's count), so its size doesn't grow with the data; a text's language
may be unknown (null). Text that is null or has no letter gets ``und`` and score 0.
"""

from __future__ import annotations

import itertools
import re
from collections import defaultdict
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from quillgrid.llm.textcore import held, joined, mix64, release, slices, word_bounds
from quillgrid.session import ship

#: Ranges of code points by script (fixed values).
SCRIPTS = {
    "latin": ((0x41, 0x24F), (0x1E00, 0x1EFF)),
    "greek": ((0x370, 0x3FF), (0x1F00, 0x1FFF)),
    "cyrillic": ((0x400, 0x52F),),
    "armenian": ((0x530, 0x58F),),
    "hebrew": ((0x590, 0x5FF),),
    "arabic": ((0x600, 0x6FF), (0x750, 0x77F)),
    "devanagari": ((0x900, 0x97F),),
    "bengali": ((0x980, 0x9FF),),
    "tamil": ((0xB80, 0xBFF),),
    "thai": ((0xE00, 0xE7F),),
    "georgian": ((0x10A0, 0x10FF),),
    "hangul": ((0x1100, 0x11FF), (0xAC00, 0xD7A3)),
    "kana": ((0x3040, 0x30FF),),
    "han": ((0x3400, 0x4DBF), (0x4E00, 0x9FFF)),
}
_NAMES = list(SCRIPTS)
_LETTER = re.compile(r"[^\W\d_]")
GRAMS = (2, 3, 4)


def script_of(word: str) -> int:
    """The script of a word's first letter: its number, -1 for another one, -2 if there is no letter."""
    m = _LETTER.search(word)
    if not m:
        return -2
    c = ord(m[0])
    return next((i for i, n in enumerate(_NAMES) if any(a <= c <= b for a, b in SCRIPTS[n])), -1)


def gram_rows(words: list[str], n_features: int) -> tuple[np.ndarray, np.ndarray]:
    """The table rows of all n-grams of all words, and the number of each word's."""
    arr, _ = joined(words)
    starts, ends = word_bounds(arr)
    wide = arr.astype(np.uint64)
    rows, owners = [], []
    for n in GRAMS:
        packed = np.full(max(0, len(arr) - n + 1), n << 40, np.uint64)
        for j in range(n):
            packed |= wide[j : len(arr) - n + 1 + j] << np.uint64(8 * j)
        first, count = starts - 1, np.maximum(ends - starts + 3 - n, 0)
        where = np.repeat(first - np.cumsum(count) + count, count) + np.arange(count.sum())
        rows.append((mix64(packed[where]) % np.uint64(n_features)).astype(np.int64))
        owners.append(np.repeat(np.arange(len(starts)), count))
    owner = np.concatenate(owners)
    order = np.argsort(owner, kind="stable")
    return np.concatenate(rows)[order], np.bincount(owner, minlength=len(starts))


@dataclass(frozen=True)
class LanguageModel:
    """languages in order; table: log probabilities, n_features rows; allowed: scripts by languages."""

    languages: tuple[str, ...]
    table: np.ndarray
    allowed: np.ndarray


def fit(docs: DataFrame, teach: Column, per_language: int = 400, n_features: int = 1 << 16, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang") -> LanguageModel:
    """A model from rows where teach holds and text and language aren't null."""
    ship(docs.sparkSession)
    usable = docs.where(teach & F.col(text_col).isNotNull() & F.col(lang_col).isNotNull()).select(F.col(id_col).cast("string").alias("id"), F.col(text_col).alias("text"), F.col(lang_col).alias("lang"))
    counts = {r["lang"]: r["n"] for r in usable.groupBy("lang").agg(F.count(F.lit(1)).alias("n")).collect()}
    languages = tuple(sorted(counts))
    if not languages:
        return LanguageModel((), np.zeros((n_features, 0), np.float32), np.zeros((len(_NAMES), 0), bool))
    limit = F.create_map(*(F.lit(x) for lang in languages for x in (lang, min(1.0, per_language / counts[lang]))))
    sample = usable.where(F.pmod(F.xxhash64("id"), F.lit(1 << 20)) < limit[F.col("lang")] * (1 << 20)).select("text", "lang")
    at = {lang: i for i, lang in enumerate(languages)}
    n_scripts = len(_NAMES)

    def count(batches):
        table = np.zeros((len(languages), n_features + n_scripts), np.int64)
        for part, texts in slices(batches, "text"):
            for t, lang in zip(texts, part.column(1).to_pylist(), strict=True):
                words = [w for w in t.lower().split() if _LETTER.search(w)]
                rows, _ = gram_rows(words, n_features)
                table[at[lang], :n_features] += np.bincount(rows, minlength=n_features)
                for s in map(script_of, words):
                    if s >= 0:
                        table[at[lang], n_features + s] += 1
        lang, feature = np.nonzero(table)
        yield pa.RecordBatch.from_arrays([pa.array(lang, pa.int32()), pa.array(feature, pa.int32()), pa.array(table[lang, feature], pa.int64())], names=["l", "f", "n"])

    found = sample.mapInArrow(count, "l int, f int, n long").groupBy("l", "f").agg(F.sum("n").alias("n")).toPandas()
    table = np.zeros((len(languages), n_features + n_scripts))
    table[found["l"].to_numpy(), found["f"].to_numpy()] = found["n"].to_numpy()
    grams, scripts = table[:, :n_features], table[:, n_features:]
    logs = np.log(grams + 0.5) - np.log(grams.sum(1, keepdims=True) + 0.5 * n_features)
    allowed = scripts >= np.maximum(1, 0.01 * scripts.sum(1, keepdims=True))
    return LanguageModel(languages, (logs.T / len(GRAMS)).astype(np.float32), allowed.T)


class Labeller:
    """Labels texts; memory: scores of recent words."""

    def __init__(self, model: LanguageModel, penalty: float = 15.0, memory: int = 300_000):
        self.model, self.penalty, self.memory = model, penalty, memory
        self.by_sign: dict[str, int] = {}
        self.forget()

    def forget(self) -> None:
        self.place: defaultdict[str, int] = defaultdict(itertools.count().__next__)
        self.known = 0
        self.scores = np.zeros((1024, len(self.model.languages)), np.float32)
        self.letters = np.zeros(1024, np.int64)

    def script(self, word: str) -> int:
        """script_of(word), remembered by first signs that are letters."""
        found = self.by_sign.get(word[0])
        if found is None:
            found = script_of(word)
            if _LETTER.match(word):
                self.by_sign[word[0]] = found
        return found

    def learn(self, words: list[str]) -> None:
        """Scores of new words, which have the next places; those without a letter, or with none of the candidates' scripts, have the same score in all languages."""
        base, n = self.known, len(words)
        while len(self.scores) < base + n:
            self.scores, self.letters = np.concatenate([self.scores, np.zeros_like(self.scores)]), np.concatenate([self.letters, np.zeros_like(self.letters)])
        rows, counts = gram_rows(words, self.model.table.shape[0])
        got = np.add.reduceat(self.model.table[rows], np.cumsum(counts) - counts, axis=0) if n else np.zeros((0, len(self.model.languages)))
        script = np.fromiter(map(self.script, words), np.int64, n)
        for i in np.unique(script).tolist():
            fits = self.model.allowed[i] if i >= 0 else None
            if fits is None or not fits.any():
                got[script == i] = 0
            elif not fits.all():
                got[np.ix_(script == i, ~fits)] = -1e4
        self.letters[base : base + n] = np.where(script == -2, 0, np.fromiter(map(len, words), np.int64, n))
        self.scores[base : base + n] = got - got.max(1, keepdims=True, initial=-np.inf)
        self.known += n

    def words(self, texts: list[str | None]) -> list[np.ndarray]:
        """Places of each text's words in the memory."""
        if len(self.place) > self.memory:
            self.forget()
        split = [(t or "").lower().split() for t in texts]
        places = [np.fromiter(map(self.place.__getitem__, ws), np.int64, len(ws)) for ws in split]
        self.learn([*itertools.islice(reversed(self.place), len(self.place) - self.known)][::-1])
        return places

    def path(self, scores: np.ndarray) -> np.ndarray:
        """The label of each word: highest total score less the switches' penalties."""
        best = int(scores.sum(0, dtype=np.float64).argmax())
        if scores.shape[1] == 1:
            return np.zeros(len(scores), np.int64)
        others = np.delete(scores, best, axis=1).max(1) - scores[:, best]
        run = np.concatenate([[0.0], np.cumsum(others, dtype=np.float64)])
        one = self.penalty * (1 - 1e-4)  # sums are rounded, and what ties is left to the programme
        if max(run.max(), run[-1] - run.min()) < one and (run - np.minimum.accumulate(run)).max() < 2 * one:
            return np.full(len(scores), best)
        return viterbi(scores, self.penalty)


def viterbi(scores: np.ndarray, penalty: float) -> np.ndarray:
    """The usual dynamic programme, by word; ties to the earlier language, and to no switch."""
    n, k = scores.shape
    if k <= 16:
        return _few(scores, penalty)
    back = np.zeros((n, k), np.int64)
    stay = np.arange(k)
    total = scores[0].astype(np.float64)
    for i in range(1, n):
        top = int(total.argmax())
        switch = total[top] - penalty
        moved = switch > total
        back[i] = np.where(moved, top, stay)
        total = np.where(moved, switch, total) + scores[i]
    out = np.zeros(n, np.int64)
    out[-1] = total.argmax()
    for i in range(n - 1, 0, -1):
        out[i - 1] = back[i, out[i]]
    return out


def _few(scores: np.ndarray, penalty: float) -> np.ndarray:
    """The programme for few languages, in plain numbers: per word the languages that switch, and from which one."""
    rows = scores.tolist()
    total, moves = rows[0], [None]
    for row in rows[1:]:
        most = max(total)
        switch = most - penalty
        if min(total) >= switch:
            moves.append(None)
            total = [t + s for t, s in zip(total, row, strict=True)]
        else:
            moves.append((total.index(most), [t < switch for t in total]))
            total = [(t if t >= switch else switch) + s for t, s in zip(total, row, strict=True)]
    out = np.zeros(len(rows), np.int64)
    at = total.index(max(total))
    for i in range(len(rows) - 1, -1, -1):
        out[i] = at
        if moves[i] and moves[i][1][at]:
            at = moves[i][0]
    return out


def label(df: DataFrame, model: LanguageModel, penalty: float = 15.0, text_col: str = "text", out_col: str = "language", spans: bool = True) -> DataFrame:
    """df with a struct column out_col: lang, score (the share of letters in spans of that language), spans (lang, first_word, n_words)."""
    ship(df.sparkSession)
    if out_col in df.columns:
        raise ValueError(f"{out_col} is a column already")
    span = pa.list_(pa.struct([("lang", pa.string()), ("first_word", pa.int32()), ("n_words", pa.int32())]))
    names = model.languages

    def run(batches):
        release()  # of the last task's model
        labeller = held("languages", lambda: Labeller(model, penalty))
        for part, texts in slices(batches, text_col):
            langs, scores, found = [], [], []
            for at in labeller.words(texts):
                letters = labeller.letters[at]
                if not names or not letters.any():
                    langs.append("und")
                    scores.append(0.0)
                    found.append([])
                    continue
                path = labeller.path(labeller.scores[at])
                share = np.bincount(path, letters, len(names))
                top = int(share.argmax())
                langs.append(names[top])
                scores.append(float(share[top] / letters.sum()))
                edge = np.flatnonzero(np.diff(path, prepend=-1)) if spans else []
                found.append([(names[path[a]], int(a), int(b - a)) for a, b in zip(edge, [*edge[1:], len(path)], strict=True)] if spans else [])
            rows = [{"lang": n, "first_word": a, "n_words": c} for f in found for n, a, c in f]
            offsets = pa.array(np.cumsum([0, *map(len, found)]), pa.int32())
            out = pa.StructArray.from_arrays([pa.array(langs, pa.string()), pa.array(scores, pa.float64()), pa.ListArray.from_arrays(offsets, pa.array(rows, span.value_type))], names=["lang", "score", "spans"])
            yield pa.RecordBatch.from_arrays([*part.columns, out], names=[*part.schema.names, out_col])

    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in df.schema.fields)
    return df.mapInArrow(run, f"{fields}, `{out_col}` struct<lang: string, score: double, spans: array<struct<lang: string, first_word: int, n_words: int>>>")
