"""Seed terms and addresses from a category graph with articles in several languages."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from webcorpus.functions.text import host_of

#: Named rules that keep a title out of the term list.
TITLE_RULES = {
    "disambiguation": lambda t: F.lower(t).rlike(r"\(disambiguation\)\s*$"),
    "list": lambda t: F.lower(t).rlike(r"^(list|lists|index|outline) of "),
    "abbreviation": lambda t: t.rlike(r"\p{Lu}") & ~t.rlike(r"\p{Ll}"),
    "named_entity": lambda t: t.rlike(r"^\S+.*\s\p{Lu}"),
}


def find_category(edges: DataFrame, term: str) -> DataFrame:
    """Rows (category) that equal the term, whatever the case."""
    names = edges.select(F.explode(F.array("parent", "child")).alias("category")).distinct()
    return names.where(F.lower("category") == term.lower())


def descend(edges: DataFrame, roots: DataFrame, max_depth: int) -> DataFrame:
    """Rows (category, depth) within ``max_depth`` steps; each category once, at its least depth, so cycles end."""
    seen = roots.select("category", F.lit(0).alias("depth"))
    front = seen
    for depth in range(1, max_depth + 1):
        step = front.join(edges, F.col("category") == F.col("parent")).select(F.col("child").alias("category")).distinct()
        front = step.join(seen, "category", "left_anti").withColumn("depth", F.lit(depth))
        seen = seen.union(front)
    return seen


def seed_terms(categories: DataFrame, category_pages: DataFrame, titles: DataFrame, keep_named_entities: bool = False) -> DataFrame:
    """Rows (article, term): titles of the categories' articles that pass the rules."""
    articles = category_pages.join(categories, "category").select("article").distinct()
    t = titles.join(articles, "article").where(~F.col("is_redirect"))
    for name, rule in TITLE_RULES.items():
        if not (keep_named_entities and name == "named_entity"):
            t = t.where(~rule(F.col("title")))
    return t.select("article", F.col("title").alias("term")).distinct()


def translated_terms(terms: DataFrame, language_links: DataFrame, langs: list[str]) -> DataFrame:
    """Rows (lang, term, en_term)."""
    links = language_links.where(F.col("lang").isin(langs))
    return links.join(terms.select("article", F.col("term").alias("en_term")), "article").select("lang", F.col("title").alias("term"), "en_term").distinct()


def seed_urls(articles: DataFrame, external_links: DataFrame, own_domain: str) -> DataFrame:
    """Addresses that the articles link to outside of the encyclopedia."""
    host = host_of(F.col("url"))
    own = (host == own_domain) | host.endswith("." + own_domain)
    return external_links.join(articles.select("article").distinct(), "article").where(~own).select("url").distinct()


def term_counts(terms: DataFrame, translated: DataFrame) -> DataFrame:
    every = terms.select(F.lit("en").alias("lang"), "term").union(translated.select("lang", "term")).distinct()
    return every.groupBy("lang").agg(F.count("*").alias("terms"))


def monolingual_kit(terms: DataFrame, translated: DataFrame, language_links: DataFrame, urls: DataFrame, lang: str) -> DataFrame:
    """Rows (kind, value): a language's seed terms, and the outside addresses (article, url) of articles that exist in it."""
    words = terms.select("term") if lang == "en" else translated.where(F.col("lang") == lang).select("term")
    here = terms.select("article") if lang == "en" else language_links.where(F.col("lang") == lang).join(terms.select("article"), "article").select("article")
    found = urls.join(here.distinct(), "article").select("url")
    return words.select(F.lit("term").alias("kind"), F.col("term").alias("value")).union(found.select(F.lit("url"), "url")).distinct()
