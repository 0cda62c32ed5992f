"""Links of fetched pages and the score that orders the frontier."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from webcorpus.functions.text import host_of, unescape_entities
from webcorpus.operators.topic import count_terms

# How links to other language versions are labelled.
LANGUAGE_HINTS = {
    "en": ("en", "eng", "english"),
    "de": ("de", "deu", "ger", "deutsch", "german"),
    "fr": ("fr", "fra", "fre", "français", "francais", "french"),
    "es": ("es", "esp", "spa", "español", "espanol", "spanish"),
    "it": ("it", "ita", "italiano", "italian"),
}


def extract_links(pages: DataFrame) -> DataFrame:
    """Rows (src, pos, dst, anchor, n_links) of every page, kept or not; targets are absolute, without fragments."""
    pattern = r'(?is)<a\s[^>]*href="([^"]*)"[^>]*>(.*?)</a>'
    pairs = F.arrays_zip(F.regexp_extract_all("html", F.lit(pattern), F.lit(1)).alias("href"), F.regexp_extract_all("html", F.lit(pattern), F.lit(2)).alias("anchor"))
    rows = pages.select(F.col("page_id").alias("src"), "url", F.size(pairs).alias("n_links"), F.posexplode(pairs).alias("pos", "a"))
    href = F.regexp_replace(F.col("a.href"), "#.*$", "")
    root = F.regexp_extract("url", r"^([a-z]+://[^/?#]+)", 1)
    base = F.regexp_extract("url", r"^([a-z]+://[^?#]*/)", 1)
    dst = F.when(href.rlike("^[a-z]+://"), href).when(href.startswith("/"), F.concat(root, href)).otherwise(F.concat(base, href))
    anchor = F.trim(unescape_entities(F.regexp_replace("a.anchor", "<[^>]*>", "")))
    return rows.select("src", "pos", dst.alias("dst"), anchor.alias("anchor"), "n_links")


def with_context(links: DataFrame, pages: DataFrame, k: int | str = "anchor") -> DataFrame:
    """Links with ``context``: the anchor, or also the ``k`` words on both sides of it in the page's text."""
    if k == "anchor":
        return links.withColumn("context", F.col("anchor"))
    between = F.transform(F.split("html", r'(?is)<a\s[^>]*href="[^"]*"[^>]*>.*?</a>'), lambda x: F.filter(F.split(F.trim(unescape_entities(F.regexp_replace(x, r"(?s)<[^>]*>", " "))), r"\s+"), lambda w: w != ""))
    around = pages.select(F.col("page_id").alias("src"), F.posexplode(F.arrays_zip(F.slice(between, F.lit(1), F.size(between) - 1).alias("before"), F.slice(between, F.lit(2), F.size(between)).alias("after"))).alias("pos", "c"))
    before = F.slice("c.before", F.greatest(F.size("c.before") - (k - 1), F.lit(1)), F.lit(k))
    words = around.select("src", "pos", before.alias("_before"), F.slice("c.after", 1, k).alias("_after"))
    text = F.concat_ws(" ", F.array_join("_before", " "), F.col("anchor"), F.array_join("_after", " "))
    return links.join(words, ["src", "pos"], "left").withColumn("context", text).drop("_before", "_after")


def priority_holds(scored: DataFrame, c: float) -> DataFrame:
    """One row (plain, holds): the largest score without the bonus, and whether every hinted link comes before all others."""
    plain = F.max(F.when(F.col("score") >= c, F.col("score") - c).otherwise(F.col("score")))
    return scored.agg(F.round(plain, 6).alias("plain"), (plain < c).alias("holds"))


def hinted_languages(pages: DataFrame, langs: list[str], include_home: bool = True) -> DataFrame:
    """Rows (host, langs): the language of pages (url, html, page_id, lang) and those that their anchors name, on pages and, if asked, home pages.

    ``pages`` are those that seed addresses point to; home pages are pages without a path, wherever they come from.
    """
    some = pages if include_home else pages.where(~F.col("url").rlike(r"^[a-z]+://[^/?#]+/?$"))
    found = extract_links(some).join(some.select(F.col("page_id").alias("src"), "url", "lang"), "src")
    named = F.filter(F.array(*[F.when(translation_hint(F.col("anchor"), x) & (F.col("lang") != x), F.lit(x)) for x in langs]), lambda x: x.isNotNull())
    rows = some.select("url", "lang").unionByName(found.select("url", F.explode(named).alias("lang"))).where(F.col("lang").isin(langs))
    per = rows.groupBy(host_of(F.col("url")).alias("host")).agg(F.array_sort(F.collect_set("lang")).alias("langs"))
    return per.where(F.size("langs") >= 2)


def translation_hint(anchor: Column, lang: str) -> Column:
    """Does the anchor name the language, as a word of its own?"""
    return F.lower(anchor).rlike(rf"(?:^|[^\p{{L}}])(?:{'|'.join(LANGUAGE_HINTS[lang])})(?:[^\p{{L}}]|$)")


def score_links(
    links: DataFrame, pages: DataFrame, domain: DataFrame, c: float = 0.0, l1: str | None = None, l2: str | None = None, symmetric: bool = False, context: str = "context", lang: str | None = "lang"
) -> DataFrame:
    """Links with score = c + p / L + sum of occurrences x weight of the terms in the surrounding text.

    ``pages`` holds (src, p, lang); c counts only for links from a page in l1 whose anchor names l2 (or back, if
    symmetric). L is the number of the source's links.
    """
    keyed = links.withColumn("_link", F.struct("src", "pos")).join(pages.select("src", "p", "lang"), "src", "left")
    found = count_terms(keyed.select("_link", F.lit("text").alias("zone"), F.col(context).alias("text"), "lang"), domain, "_link", lang).groupBy("_link").agg(F.sum(F.col("n") * F.col("weight")).alias("around"))
    outgoing = F.count("*").over(Window.partitionBy("src"))
    bonus = F.lit(0.0)
    if l1 and l2:
        toward = (F.col("lang") == l1) & translation_hint(F.col("anchor"), l2)
        if symmetric:
            toward = toward | ((F.col("lang") == l2) & translation_hint(F.col("anchor"), l1))
        bonus = F.when(toward, F.lit(float(c))).otherwise(F.lit(0.0))
    scored = keyed.join(found, "_link", "left").withColumn("n_out", outgoing)
    return scored.withColumn("score", bonus + F.coalesce("p", F.lit(0.0)) / F.col("n_out") + F.coalesce("around", F.lit(0.0))).drop("_link")


def merge_links(scored: DataFrame) -> DataFrame:
    """One row per target with its best score."""
    return scored.groupBy("dst").agg(F.max("score").alias("score"))


def site_languages(pages: DataFrame) -> DataFrame:
    """Sites with at least two languages: (host, langs)."""
    lang = F.regexp_extract("html", r'(?i)<html[^>]*\slang="([^"]*)"', 1)
    per = pages.select(host_of(F.col("url")).alias("host"), lang.alias("lang")).where("lang <> ''").groupBy("host").agg(F.array_sort(F.collect_set("lang")).alias("langs"))
    return per.where(F.size("langs") >= 2)
