"""Corpus pipeline: from raw documents to packed training sequences.

Each stage takes (spark, docs, sf_dir), works on all rows that its predecessor kept, and returns a
DataFrame; all but the last return the columns of documents. Stages are written as Parquet in the
shared folder and read again, so a lost executor costs no more than one stage's tasks.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from quillgrid.llm import chosenpath, langid, packing, pii, toxicity
from quillgrid.llm.queries import KEY, vocabulary
from quillgrid.llm.textcore import unused
from quillgrid.session import materialize, table

#: No SQL: the models are fitted. tests/llm holds the stages against brute force.
ORACLE_SQL = None


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose chance to be toxic is under one half; the model is fitted to the labelled ones among them.

    Null and empty texts have no words, so the model's base chance; without labelled rows nothing is
    dropped. Repeated rows are judged alike. Any further columns are kept, whatever their names.
    """
    model, out = toxicity.fit(docs, table(spark, sf_dir, "labels")), unused("_toxicity", docs)
    return toxicity.score(docs, model, out_col=out).where(F.col(out)["p_toxic"] < 0.5).drop(out)


def drop_unknown_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with letters, half of them or more in spans of one language; the model learns from rows with a language.

    Null texts and those without a letter go. Rows with a null id are learned from. Ties go to the
    earlier language's name. Further columns are kept, whatever their names; an empty table stays empty.
    """
    model, out = langid.fit(docs, F.coalesce(F.crc32(F.col("doc_id").cast("string")) % 3 != 1, F.lit(True))), unused("_language", docs)
    found = F.col(out)
    return langid.label(docs, model, out_col=out, spans=False).where((found["lang"] != "und") & (found["score"] >= 0.5)).drop(out)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document, that of the least id, of each group of near copies.

    Null ids come last; texts without words (null, empty) are one group; repeated rows are copies.
    Further columns are kept, whatever their names; an empty table stays empty.
    """
    return chosenpath.deduplicated(docs)


def pseudonymise(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with pseudonyms for personal data; lengths stay as they are, and so do null texts and all other columns."""
    return pii.pseudonymise(docs, KEY)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The pieces of all documents in sequences of 2048 tokens; a null text is empty, so one token. Other columns are not read."""
    return packing.pack(docs, vocabulary("word_bpe_49k.json"), memory=200_000)  # workers hold other stages' code and buffers too


STAGES = [
    ("toxicity", drop_toxic),
    ("language", drop_unknown_language),
    ("near_copies", drop_near_copies),
    ("pseudonyms", pseudonymise),
    ("packing", pack),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over the documents of sf_dir."""
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = stage(spark, docs, sf_dir)
        if name != STAGES[-1][0]:
            docs = materialize(docs)
    return docs
