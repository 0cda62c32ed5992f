"""From raw documents to packed training sequences: quality, language, near-copies, personal data, packing."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from webcorpus.llm import langid, neardup, packing, pii, quality
from webcorpus.llm.common import materialise, table
from webcorpus.llm.queries import vocabulary


def good_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps the documents that the byte network scores at 0.3 or more; it is fitted on labelled rows of the raw tables."""
    return quality.keep_good(docs, quality.train_quality(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels")))


def known_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps the documents whose letters a learned language explains, by scripts and trigrams; mixed documents stay."""
    return langid.keep_identified(docs, langid.train_languages(table(spark, sf_dir, "documents")))


def one_of_each(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps the first document of every group of near-copies (five words, similarity 0.8)."""
    return neardup.keep_one_each(docs)


def without_personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Replaces personal data by its kind and counts the characters anew."""
    return pii.mask_personal_data(docs, pii.tagger(), length_col="n_chars" if "n_chars" in docs.columns else None)


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The pieces of all documents in sequences of 2048 tokens, with their ids."""
    return packing.pack(docs, vocabulary("word_bpe_49k.json"), with_ids=True)


STAGES = [
    ("quality", good_quality),
    ("language", known_language),
    ("near_duplicates", one_of_each),
    ("personal_data", without_personal_data),
    ("packing", packed),
]
#: Fitted networks can't be written in SQL; the stages are tested against plain versions of themselves.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = materialise(stage(spark, docs, sf_dir), f"pipeline-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
