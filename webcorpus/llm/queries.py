"""The registered queries of the training-data operators, each over its whole table, and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from webcorpus.llm import ann, byte_bpe, langid, licenses, neardup, packing, pii, quality, secret_scan, tiff
from webcorpus.llm.common import crc32_of_id, table

#: Where the public vocabularies lie is a parameter; by default the installed package knows.
Query = Callable[[SparkSession, str], DataFrame]


def vocabulary(name: str) -> str:
    from webcorpus import _tokenizer_assets

    return _tokenizer_assets.path(name)


def splitting_pattern() -> str:
    from webcorpus import _tokenizer_assets

    return _tokenizer_assets.PATTERN


def op1_personal_data(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.personal_digest(table(spark, sf_dir, "documents"), pii.tagger())


def op2_nearest_vectors(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = table(spark, sf_dir, "embeddings")
    return ann.nearest(rows, rows.where(F.col("vec_id") % 50 == 0))


def op3_license_sentences(spark: SparkSession, sf_dir: str) -> DataFrame:
    return licenses.scan_licenses(table(spark, sf_dir, "documents"))


def op4_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(table(spark, sf_dir, "documents"), vocabulary("word_bpe_49k.json"))


def op5_tiff_pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    return tiff.media_digest(table(spark, sf_dir, "documents"))


def op6_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return neardup.near_duplicates(table(spark, sf_dir, "documents"), words=4)


def op7_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels")
    scored = quality.score_quality(docs, quality.train_quality(docs, labels))
    held_out = F.coalesce(crc32_of_id(F.col("doc_id")) % 5 == 0, F.lit(False))
    return scored.select("doc_id", held_out.alias("held_out"), "score", (F.col("score") >= 0.3).cast("int").alias("predicted"))


def op8_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secret_scan.secret_digest(table(spark, sf_dir, "documents"))


def op9_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    found = langid.identify(docs, langid.train_languages(docs))
    held_out = F.coalesce(crc32_of_id(F.col("doc_id")) % 3 == 1, F.lit(False))
    return found.select("doc_id", held_out.alias("held_out"), "lang_pred", "score")


def op10_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return byte_bpe.token_digest(table(spark, sf_dir, "documents"), vocabulary("byte_bpe_multi_50k.tiktoken"), splitting_pattern())


QUERIES: dict[str, Query] = {
    f.__name__: f
    for f in (op1_personal_data, op2_nearest_vectors, op3_license_sentences, op4_packing, op5_tiff_pages, op6_near_duplicates, op7_quality, op8_secrets, op9_language, op10_byte_bpe)
}
ORACLES: dict[str, str] = {"op3_license_sentences": licenses.oracle()}
