"""Yields and accuracies."""

from __future__ import annotations

from math import ceil

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def sample_items(z: float = 1.96, width: float = 0.10, share: float = 0.5) -> float:
    return z * z * share * (1 - share) / (width * width)


def sample_size(z: float = 1.96, width: float = 0.10, share: float = 0.5, population: int | None = None) -> int:
    """Items to judge for an interval of +- width at the confidence of z, with the correction for a finite population."""
    n = sample_items(z, width, share)
    return ceil(n if population is None else n / (1 + (n - 1) / population))


def sample_size_of(population: Column, z: float = 1.96, width: float = 0.10, share: float = 0.5) -> Column:
    """The same for a column of populations."""
    n = F.lit(sample_items(z, width, share))
    return F.ceil(n / (1 + (n - 1) / population))


def sample_pairs(pairs: DataFrame, n: int, seed: int = 7) -> DataFrame:
    """A repeatable random sample without replacement: the n first in the order of a seeded hash."""
    return pairs.orderBy(F.xxhash64("a", "b", F.lit(seed)), "a", "b").limit(n)


def precision(judged: DataFrame, verdict: str = "verdict") -> DataFrame:
    """One row: counts of the verdicts, strict (parallel only) and lenient (borderline too) precision."""
    n = lambda v: F.count_if(F.col(verdict) == v)
    strict, lenient = n("parallel"), n("parallel") + n("borderline")
    return judged.agg(n("parallel").alias("parallel"), n("borderline").alias("borderline"), n("not").alias("not_parallel"), F.round(strict / F.count("*"), 6).alias("strict"), F.round(lenient / F.count("*"), 6).alias("lenient"))


def precision_recall(found: DataFrame, truth: DataFrame, keys: list[str]) -> DataFrame:
    hits = found.select(*keys).distinct().withColumn("f", F.lit(1)).join(truth.select(*keys).distinct().withColumn("t", F.lit(1)), keys, "full")
    both = F.count_if(F.col("f").isNotNull() & F.col("t").isNotNull())
    return hits.agg(both.alias("hits"), F.count("f").alias("found"), F.count("t").alias("truths"), F.round(both / F.nullif(F.count("f"), F.lit(0)), 6).alias("precision"), F.round(both / F.nullif(F.count("t"), F.lit(0)), 6).alias("recall"))


def tokens_by_language(blocks: DataFrame, ids: DataFrame, id_col: str = "page_id") -> DataFrame:
    main = blocks.where(F.col("crawlinfo").isNull()).join(ids.select(id_col, "lang").distinct(), id_col)
    return main.groupBy("lang").agg(F.sum("words").alias("tokens"), F.count_distinct(id_col).alias("documents"))


def language_errors(marked: DataFrame) -> DataFrame:
    """Rows (lang, paragraphs, errors, accuracy) of (lang, lang_pred)."""
    wrong = F.count_if(~F.col("lang").eqNullSafe(F.col("lang_pred")))
    return marked.groupBy("lang").agg(F.count("*").alias("paragraphs"), wrong.alias("errors"), F.round(1 - wrong / F.count("*"), 6).alias("accuracy"))


def excluding_worst_document(marked: DataFrame, id_col: str = "doc_id") -> DataFrame:
    """The same without each language's document of most errors (ties: the smaller id)."""
    wrong = marked.groupBy("lang", id_col).agg(F.count_if(~F.col("lang").eqNullSafe(F.col("lang_pred"))).alias("e"))
    worst = wrong.groupBy("lang").agg(F.max_by(id_col, F.struct("e", -F.col(id_col))).alias(id_col))
    return language_errors(marked.join(worst, ["lang", id_col], "left_anti"))


def boilerplate_errors(judged: DataFrame, by: str = "lang") -> DataFrame:
    """Rows (lang, paragraphs, good_lost, bad_missed, error_rate) of (lang, is_good, is_marked)."""
    lost, missed = F.count_if(F.col("is_good") & F.col("is_marked")), F.count_if(~F.col("is_good") & ~F.col("is_marked"))
    return judged.groupBy(by).agg(F.count("*").alias("paragraphs"), lost.alias("good_lost"), missed.alias("bad_missed"), F.round((lost + missed) / F.count("*"), 6).alias("error_rate"))


def reduction(before: DataFrame, dropped: DataFrame) -> DataFrame:
    n = before.agg(F.count("*").alias("documents"))
    return n.crossJoin(dropped.agg(F.count("*").alias("dropped"))).withColumn("reduction", F.round(F.col("dropped") / F.col("documents"), 6))


def class_balance(examples: DataFrame) -> DataFrame:
    pos = F.count_if(F.col("label") == 1)
    return examples.agg(pos.alias("positive"), (F.count("*") - pos).alias("negative"))


def running_share(rows: DataFrame, order: str, flag: str) -> DataFrame:
    upto = Window.orderBy(order).rowsBetween(Window.unboundedPreceding, 0)
    return rows.select(order, F.round(F.sum(F.col(flag).cast("int")).over(upto) / F.count("*").over(upto), 6).alias("share"))
