"""From raw documents to packed training sequences: five stages, each one operator over all that the stage before kept."""

from __future__ import annotations

from sampled_analytics import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sampled_analytics.deploy import ship_package
from sampled_analytics.llm.decontamination import drop_leaks
from sampled_analytics.llm.language import UNKNOWN, language_of, train
from sampled_analytics.llm.near_duplicates import keep_one
from sampled_analytics.llm.packing import pack
from sampled_analytics.llm.shared import free_name, stash
from sampled_analytics.llm.substrings import cut_repeats


def language_id(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose language is known; without a text or a letter, or between two languages, a document goes.

    The classifier is fitted on a bounded sample of the stage's own labelled documents.  If none is labelled, letters alone decide.
    """
    ship_package(spark)
    model = train(docs)
    if model is None:
        return docs.where(F.col("text").rlike(r"\p{L}"))
    found = free_name("found", docs)
    told = docs.withColumn(found, language_of(model, F.col("text")))
    return told.where((F.col(f"{found}.lang_pred") != UNKNOWN) & ~F.col(f"{found}.ambiguous")).drop(found)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each class of near duplicates."""
    ship_package(spark)
    return keep_one(docs)


def substring_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts without passages that an earlier document has; ``n_chars`` follows the text."""
    ship_package(spark)
    removed = free_name("removed", docs)
    cut = cut_repeats(docs, removed_col=removed)
    chars = F.when(F.size(removed) > 0, F.length("text").cast("long")).otherwise(F.col("n_chars"))
    return cut.select(*(chars.alias(c) if c == "n_chars" else F.col(c) for c in docs.columns))


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold no benchmark item."""
    ship_package(spark)
    return drop_leaks(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of the documents, placed in sequences of 2048 tokens."""
    ship_package(spark)
    return pack(docs, _tokenizer_assets.path("word_bpe_49k.json"))


STAGES = [("language_id", language_id), ("near_duplicates", near_duplicates), ("substring_dedup", substring_dedup), ("decontamination", decontamination), ("packing", packing)]

#: Language identification, sketches, content-defined chunks, tiling and bin filling have no SQL form; tests compare stages with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over ``documents``, each read back from what the one before wrote."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = stash(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
