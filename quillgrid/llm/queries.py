"""The registered queries of this package: each applies its operator, with production parameters, to its whole table."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from quillgrid.session import table

#: The key of the registered pseudonym query; a real run passes a secret one.
KEY = b"registered query"


def vocabulary(name: str) -> str:
    """A public tokenizer file."""
    from quillgrid import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op1_retrieval_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from quillgrid.llm import packing

    return packing.pack(table(spark, sf_dir, "documents"), vocabulary("word_bpe_49k.json"))


def op2_bpe_round_trip(spark: SparkSession, sf_dir: str) -> DataFrame:
    from quillgrid.llm import bpe

    return bpe.round_trip(table(spark, sf_dir, "documents"), vocabulary("byte_bpe_50k.json"))


def op3_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    from quillgrid.llm import quality

    return quality.judge(table(spark, sf_dir, "documents"))


def op4_voronoi_knn(spark: SparkSession, sf_dir: str) -> DataFrame:
    from quillgrid.llm import voronoi

    return voronoi.knn_join(table(spark, sf_dir, "embeddings"), F.col("vec_id") % 50 == 0)


def op5_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    from quillgrid.llm import wordpiece

    return wordpiece.token_counts(table(spark, sf_dir, "documents"), vocabulary("piece_bpe_32k.model"))


def op6_pseudonyms(spark: SparkSession, sf_dir: str) -> DataFrame:
    from quillgrid.llm import pii

    found = pii.pseudonymise(table(spark, sf_dir, "documents").select("doc_id", "text"), KEY, counts_col="found")
    return found.select("doc_id", "text", *(F.col("found")[k].alias(f"n_{k}") for k in pii.KINDS))


def op7_chosen_path_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    from quillgrid.llm import chosenpath

    return chosenpath.join(table(spark, sf_dir, "documents"))


def op8_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    from quillgrid.llm import toxicity

    docs = table(spark, sf_dir, "documents")
    scored = toxicity.score(docs.select("doc_id", "text"), toxicity.fit(docs, table(spark, sf_dir, "labels")))
    return scored.select("doc_id", F.col("toxicity.severity").alias("severity"), F.col("toxicity.p_toxic").alias("p_toxic"), F.col("toxicity.grade").alias("grade"), (F.col("toxicity.p_toxic") >= 0.5).alias("toxic"))


def op9_suffix_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    from quillgrid.llm import suffixtree

    return suffixtree.score(table(spark, sf_dir, "documents"), F.crc32(F.col("doc_id").cast("string")) % 10 == 0)


def op10_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    from quillgrid.llm import langid

    docs = table(spark, sf_dir, "documents")
    held = F.coalesce(F.crc32(F.col("doc_id").cast("string")) % 3 == 1, F.lit(False))
    labelled = langid.label(docs.select("doc_id", "text"), langid.fit(docs, ~held), spans=False)
    return labelled.select("doc_id", held.alias("held_out"), F.col("language.lang").alias("lang_pred"), F.col("language.score").alias("score"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {k: v for k, v in globals().items() if k.startswith("op") and k[2].isdigit()}


def oracle_sql() -> dict[str, str]:
    from quillgrid.llm import oracles

    return dict(oracles.SQL)
