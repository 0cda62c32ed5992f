"""The alternatives that the methods are compared with."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from webcorpus.functions.text import tokenize
from webcorpus.operators.pairs import candidate_pairs

# The tags that a page's source is compared by; others share one code.
TAGS = ("html", "head", "meta", "title", "style", "script", "body", "nav", "ul", "li", "a", "div", "article", "h1", "h2", "h3", "p", "b", "br", "footer", "img", "table", "tr", "td")
QUERY_QUOTA = 5000


def query_bootstrap(terms: DataFrame, docs: DataFrame, tuple_size: int = 3, n_queries: int = 100, top: int = 10) -> DataFrame:
    """Seed documents by search: fixed pseudo-random tuples of single-word terms against an inverted index.

    Rows (query, rank, doc_id): documents by number of the query's terms they hold, ties to the smaller id.
    """
    if n_queries > QUERY_QUOTA:
        raise ValueError(f"the quota is {QUERY_QUOTA} queries")
    # a user-made list of terms: its numbering passes one task
    words = terms.where(~F.contains("term", F.lit(" "))).select("term").distinct()
    numbered = words.select("term", (F.row_number().over(Window.orderBy(F.md5("term"), "term")) - 1).cast("long").alias("t"))
    total = words.agg(F.count("*").alias("total"))
    picks = docs.sparkSession.range(n_queries).select(F.col("id").alias("query"), F.explode(F.sequence(F.lit(0), F.lit(tuple_size - 1))).alias("j"))
    picks = picks.crossJoin(F.broadcast(total)).select("query", ((F.col("query") * 7919 + F.col("j") * 104729) % F.col("total")).alias("t"))
    wanted = picks.join(numbered, "t").select("query", "term").distinct()
    index = docs.select("doc_id", F.explode(F.array_distinct(tokenize(F.col("text")))).alias("term"))
    hits = index.join(F.broadcast(wanted), "term").groupBy("query", "doc_id").agg(F.count("*").alias("n"))  # quota x tuple size rows
    rank = F.row_number().over(Window.partitionBy("query").orderBy(F.desc("n"), "doc_id"))
    return hits.withColumn("rank", rank).where(F.col("rank") <= top).select("query", "rank", "doc_id")


def tag_sequence(html: Column) -> Column:
    """A page's tags in order, one character each."""
    names = F.regexp_extract_all(F.lower(html), F.lit(r"<([a-z0-9]+)"), F.lit(1))
    known = F.array(*[F.lit(t) for t in TAGS])
    return F.array_join(F.transform(names, lambda t: F.char(F.array_position(known, t) + 64)), "")


def source_similarity(features: DataFrame, pages: DataFrame, l1: str, l2: str, parts: int = 16) -> DataFrame:
    """Candidate pairs (a, b) with the edit distance of their tag sequences by the longer one.

    Pages of a site, depth and sequence meet as one group (dealt over ``parts``), and every two sequences that meet are compared once.
    """
    seq = pages.select("page_id", tag_sequence(F.col("html")).alias("s"))
    kinds = seq.groupBy("s").agg(F.min("page_id").alias("kind"))
    placed = features.select("page_id", "host", "lang", "depth").join(seq.join(kinds, "s").select("page_id", "kind"), "page_id")
    groups = placed.groupBy("host", "lang", "depth", "kind", F.pmod("page_id", F.lit(parts)).alias("part")).agg(F.collect_list("page_id").alias("page_id"))
    met = candidate_pairs(groups, l1, l2, cols=("kind",)).select("a", "b", "kind_a", "kind_b")
    both = met.select("kind_a", "kind_b").distinct()
    both = both.join(kinds.withColumnsRenamed({"kind": "kind_a", "s": "s_a"}), "kind_a").join(kinds.withColumnsRenamed({"kind": "kind_b", "s": "s_b"}), "kind_b")
    distance = F.levenshtein("s_a", "s_b") / F.greatest(F.length("s_a"), F.length("s_b"), F.lit(1))
    apart = met.join(both.select("kind_a", "kind_b", distance.alias("distance")), ["kind_a", "kind_b"])
    # few rows, of which each stands for many pairs
    apart = apart.repartition(int(pages.sparkSession.conf.get("spark.sql.shuffle.partitions")), "a", "b")
    return apart.select(F.explode("a").alias("a"), "b", "distance").select("a", F.explode("b").alias("b"), "distance")
