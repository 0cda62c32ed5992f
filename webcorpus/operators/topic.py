"""Domain definitions, term counting and the page relevance score.

A definition is rows (weight, term, subdomain, lang). Terms and text are stemmed alike; occurrences of a term of several words are
counted as runs of stems, overlaps included. ``count_terms`` broadcasts a definition only where its caller says that it is a user-made list
(``small``); else the optimiser decides by its measured size.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from webcorpus.functions.text import stem, tokenize
from webcorpus.operators.blocks import main_content, page_metadata

# The zones of a page and their weights.
LOCATION_WEIGHTS = {"title": 10, "metadata": 4, "keywords": 2, "text": 1}
#: Size of the sieve of a definition, in 64-bit numbers: a million bits, whatever the definition's size.
SIEVE_LONGS = 1 << 14


def load_domain(spark, path: str) -> DataFrame:
    """A semicolon-separated file of weight; term; subdomains (comma-separated, may be missing)."""
    rows = spark.read.csv(path, sep=";", schema="weight double, term string, subdomain string", ignoreLeadingWhiteSpace=True, ignoreTrailingWhiteSpace=True)
    return rows.select("weight", F.lower("term").alias("term"), F.explode_outer(F.split("subdomain", r"\s*,\s*")).alias("subdomain"))


def page_zones(pages: DataFrame, blocks: DataFrame) -> DataFrame:
    """Rows (page_id, zone, text) of the four zones of pages; a zone that a page lacks has no row. The plain text is the main
    content of ``blocks``, in order and without the title."""
    meta = page_metadata(F.col("html"))
    head = F.array(*[F.struct(F.lit(zone).alias("zone"), meta[name].alias("text")) for zone, name in (("title", "title"), ("metadata", "meta:description"), ("keywords", "meta:keywords"))])
    heads = pages.select("page_id", F.inline(head)).where(F.col("text").isNotNull())
    body = main_content(blocks).where("type IS NULL OR type <> 'title'").groupBy("page_id").agg(F.array_sort(F.collect_list(F.struct("pos", "text"))).alias("b"))
    return heads.unionByName(body.select("page_id", F.lit("text").alias("zone"), F.array_join(F.col("b.text"), " ").alias("text")))


def stemmed(text: Column, lang: Column | None) -> Column:
    tokens = tokenize(text)
    return tokens if lang is None else F.transform(tokens, lambda w: stem(w, lang))


def possible_term(terms: DataFrame) -> Column:
    """Of a row's ``stems``, whether they can be among those of ``terms``: true for all that are, and for few others.

    One bit per hash of a term, in one array that every task holds; so what can't be a term isn't shuffled.
    """
    slot = F.pmod(F.xxhash64("stems"), F.lit(64 * SIEVE_LONGS))
    at, bit = F.shiftright(slot, 6), F.call_function("shiftleft", F.lit(1).cast("long"), F.pmod(slot, F.lit(64)).cast("int"))
    held = terms.groupBy(at.alias("id")).agg(F.bit_or(bit).alias("m"))
    every = terms.sparkSession.range(SIEVE_LONGS).join(held, "id", "left").select("id", F.coalesce("m", F.lit(0).cast("long")).alias("m"))
    bits = every.agg(F.transform(F.array_sort(F.collect_list(F.struct("id", "m"))), lambda x: x["m"]).alias("bits"))
    return F.get(bits.scalar(), at.cast("int")).bitwiseAND(bit) != 0


def count_terms(zones: DataFrame, domain: DataFrame, key: str = "page_id", lang: str | None = "lang", max_words: int = 4, small: bool = False, sieve: bool = False) -> DataFrame:
    """Rows (key, zone, term, weight, subdomain, n): occurrences of each term in each zone.

    With ``sieve`` only runs that can be terms reach the join. It reads the definition once more, which should be a stored one.
    """
    lang_col = None if lang is None else F.col(lang)
    words = zones.select(key, "zone", stemmed(F.col("text"), lang_col).alias("w"))
    # runs of n stems by zipping the list with itself, shifted: linear in the text
    def runs_of(n: int) -> Column:
        run = F.col("w")
        for k in range(1, n):
            run = F.zip_with(run, F.slice("w", F.lit(k + 1), F.greatest(F.size("w") - k, F.lit(0))), lambda a, b: F.concat_ws(" ", a, F.when(b.isNotNull(), b)))
        whole = F.slice(run, F.lit(1), F.greatest(F.size("w") - (n - 1), F.lit(0)))
        return whole

    runs = [runs_of(n) for n in range(1, max_words + 1)]
    seen = words.select(key, "zone", F.explode(F.concat(*runs)).alias("stems"))
    terms = domain.withColumn("stems", F.array_join(stemmed(F.col("term"), None if lang is None else F.col("lang")), " ")).where("stems <> ''")
    # terms that are one after stemming count once, by the largest weight; each of their subdomains stays
    best = terms.groupBy("stems").agg(F.max("weight").alias("weight"), F.min("term").alias("term"))
    first = terms.groupBy("stems").agg(F.array_join(F.array_sort(F.collect_set("subdomain")), ",").alias("subdomain"))
    terms = best.join(first, "stems")
    if sieve:
        seen = seen.where(possible_term(best))
    hits = seen.join(F.broadcast(terms) if small else terms, "stems")
    return hits.groupBy(key, "zone", "term", "weight", "subdomain").agg(F.count("*").alias("n"))


def zone_weight() -> Column:
    return F.element_at(F.create_map(*[F.lit(x) for kv in LOCATION_WEIGHTS.items() for x in kv]), F.col("zone"))


def relevance(counts: DataFrame, key: str = "page_id") -> DataFrame:
    """Rows (key, p, m): sum of occurrences x term weight x zone weight, and distinct terms in the plain text."""
    return counts.groupBy(key).agg(F.sum(F.col("n") * F.col("weight") * zone_weight()).alias("p"), F.count_distinct(F.when(F.col("zone") == "text", F.col("term"))).alias("m"))


def classify(pages: DataFrame, scores: DataFrame, t1: float, t2: int, key: str = "page_id") -> DataFrame:
    """All pages with p, m (0 without a match) and relevant = p > t1 and m > t2, both strictly."""
    out = pages.join(scores, key, "left").withColumns({"p": F.coalesce("p", F.lit(0.0)), "m": F.coalesce("m", F.lit(0))})
    return out.withColumn("relevant", (F.col("p") > t1) & (F.col("m") > t2))


def threshold_sweep(scores: DataFrame, grid: list[tuple[float, int]], truth: DataFrame, key: str = "doc_id") -> DataFrame:
    """Rows (t1, t2, kept, hits, truths) for a short list of settings."""
    spark = scores.sparkSession
    settings = F.broadcast(spark.createDataFrame([(float(a), int(b)) for a, b in grid], "t1 double, t2 int"))
    marked = scores.join(truth.select(key, F.lit(1).alias("is_true")), key, "left")
    ok = (F.col("p") > F.col("t1")) & (F.col("m") > F.col("t2"))
    return marked.crossJoin(settings).groupBy("t1", "t2").agg(F.count_if(ok).alias("kept"), F.count_if(ok & F.col("is_true").isNotNull()).alias("hits"), F.count("is_true").alias("truths"))


def subdomain_scores(counts: DataFrame, key: str = "page_id") -> DataFrame:
    per = counts.groupBy(key, "subdomain").agg(F.sum(F.col("n") * F.col("weight") * zone_weight()).alias("score"))
    return per.groupBy(key).agg(F.max_by("subdomain", F.struct("score", "subdomain")).alias("subdomain"), F.max("score").alias("score"))


def annotate_topic(blocks: DataFrame, domain: DataFrame, id_col: str = "page_id", lang: str | None = "lang") -> DataFrame:
    """Blocks with ``topic``: the terms found in each, sorted; null where there is none."""
    keyed = blocks.withColumn("_key", F.struct(id_col, "pos"))
    zones = keyed.select("_key", F.lit("text").alias("zone"), "text", *([lang] if lang else []))
    found = count_terms(zones, domain, "_key", lang, sieve=True).groupBy("_key").agg(F.array_sort(F.collect_set("term")).alias("topic"))
    return keyed.join(found, "_key", "left").drop("_key")


def domain_precision(judged: DataFrame) -> DataFrame:
    """Rows (lang, documents, hits, precision) of (lang, hit), and one for all languages together (lang is null)."""
    hits = F.count_if("hit")
    return judged.rollup("lang").agg(F.count("*").alias("documents"), hits.alias("hits"), F.round(hits / F.count("*"), 6).alias("precision"))


def export_terms(domain: DataFrame, path: str) -> None:
    """A list to edit by hand: weight; term; subdomains."""
    domain.select("weight", "term", "subdomain").write.csv(path, sep=";", mode="overwrite", ignoreLeadingWhiteSpace=False, ignoreTrailingWhiteSpace=False)
