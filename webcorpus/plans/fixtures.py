"""Inputs derived from the given tables by fixed rules, so that Spark and SQL build the same rows."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from webcorpus.functions.text import tokenize

NATIVE_NAMES = {"en": "English", "de": "Deutsch"}


def domain_from_benchmark(benchmark: DataFrame, documents: DataFrame) -> DataFrame:
    """Rows (weight, term, subdomain): words of six letters and more on at most a twentieth of the documents, weighed
    by rarity, and adjacent word pairs of nine letters and more."""
    words = benchmark.select("item_id", tokenize(F.col("text")).alias("w"))
    single = words.select((F.col("item_id") % 4).alias("sub"), F.explode("w").alias("term")).where(F.length("term") >= 6)
    single = single.groupBy("term").agg(F.min("sub").alias("sub"))
    df = documents.select("doc_id", F.explode(F.array_distinct(tokenize(F.col("text")))).alias("term")).join(single.select("term"), "term").groupBy("term").agg(F.count("*").alias("df"))
    total = documents.agg(F.count("*").alias("total"))
    rare = single.join(df, "term", "left").crossJoin(F.broadcast(total)).withColumn("df", F.coalesce("df", F.lit(0))).where(F.col("df") * 20 <= F.col("total"))
    weight = F.when(F.col("df") == 0, 10.0).otherwise(F.greatest(F.lit(1.0), F.floor(F.lit(10.0) / F.col("df") + 0.5).cast("double")))
    one = rare.select(weight.alias("weight"), "term", F.col("sub").cast("string").alias("subdomain"))
    pairs = words.select((F.col("item_id") % 4).alias("sub"), F.explode(F.transform(F.sequence(F.lit(1), F.size("w") - 1), lambda i: F.array_join(F.slice("w", i, 2), " "))).alias("term")).where(F.length("term") >= 10)
    two = pairs.groupBy("term").agg(F.min("sub").alias("sub")).select(F.lit(3.0).alias("weight"), "term", F.col("sub").cast("string").alias("subdomain"))
    return one.unionByName(two)


def domain_truth(benchmark: DataFrame, documents: DataFrame) -> DataFrame:
    """Documents that hold a whole benchmark text: candidates share its first six words, then the text is looked for."""
    first = lambda c: F.array_join(F.slice(F.split(c, r"\s+"), 1, 6), " ")
    items = benchmark.select("item_id", F.col("text").alias("needle"), first(F.col("text")).alias("head"))
    w = documents.select("doc_id", "text", F.split("text", r"\s+").alias("w"))
    heads = w.select("doc_id", "text", F.explode(F.array_distinct(F.transform(F.sequence(F.lit(1), F.greatest(F.size("w") - 5, F.lit(1))), lambda i: F.array_join(F.slice("w", i, 6), " ")))).alias("head"))
    return heads.join(items, "head").where(F.contains("text", F.col("needle"))).select("doc_id").distinct()


def category_graph(region: DataFrame, nation: DataFrame, part: DataFrame) -> DataFrame:
    """Rows (parent, child): root, regions, nations; root, part types, brands; and one edge back per region (cycles)."""
    r = region.select(F.lit("root").alias("parent"), F.lower("r_name").alias("child"))
    n = nation.join(region, nation["n_regionkey"] == region["r_regionkey"]).select(F.lower("r_name").alias("parent"), F.lower("n_name").alias("child"))
    t = part.select(F.lit("root").alias("parent"), F.lower("p_type").alias("child")).distinct()
    b = part.select(F.lower("p_type").alias("parent"), F.lower("p_brand").alias("child")).distinct()
    back = region.select(F.lower("r_name").alias("parent"), F.lit("root").alias("child"))
    return r.union(n).union(t).union(b).union(back).distinct()


def category_articles(part: DataFrame) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(category_pages, titles, language_links) over parts; every 17th title is a list page and every 19th a disambiguation."""
    pages = part.select(F.lower("p_brand").alias("category"), F.col("p_partkey").alias("article"))
    key = F.col("p_partkey")
    title = F.when(key % 17 == 0, F.concat(F.lit("List of "), "p_name")).when(key % 19 == 0, F.concat("p_name", F.lit(" (disambiguation)"))).when(key % 23 == 0, F.upper("p_name")).when(key % 29 == 0, F.initcap("p_name")).otherwise(F.col("p_name"))
    titles = part.select(key.alias("article"), F.concat_ws(" ", title, key.cast("string")).alias("title"), (key % 31 == 0).alias("is_redirect"))
    langs = F.array(F.when(key % 2 == 0, "de"), F.when(key % 3 == 0, "fr"), F.when(key % 5 == 0, "es"))
    links = part.select(key.alias("article"), F.explode(F.filter(langs, lambda x: x.isNotNull())).alias("lang"), "p_name").select("article", "lang", F.concat_ws(" ", F.reverse("p_name"), "lang", F.col("article").cast("string")).alias("title"))
    return pages, titles, links


def external_links(part: DataFrame, pages: DataFrame) -> DataFrame:
    """Rows (article, url): for every tenth article the page of its number, and a link into the encyclopedia's own domain."""
    total = pages.agg(F.count("*").alias("n"))
    wanted = part.where("p_partkey % 10 = 0").crossJoin(F.broadcast(total)).select(F.col("p_partkey").alias("article"), (F.col("p_partkey") % F.col("n")).alias("page_id"))
    outside = wanted.join(pages.select("page_id", "url"), "page_id").select("article", "url")
    return outside.union(wanted.select("article", F.concat(F.lit("http://de.encyclopedia.example/wiki/"), F.col("article").cast("string"))))


def planted_meta(pages: DataFrame) -> DataFrame:
    """Pages with keywords and description from the first five words of the article, for even page_id only."""
    words = F.array_join(F.slice(tokenize(F.regexp_replace(F.regexp_extract("html", r"(?is)<article[^>]*>(.*?)(?:</article>|$)", 1), r"(?s)<[^>]*>", " ")), 1, 5), " ")
    tags = F.concat(F.lit('</title><meta name="keywords" content="'), words, F.lit('"><meta name="description" content="'), words, F.lit('">'))
    return pages.withColumn("html", F.when(F.col("page_id") % 2 == 0, F.replace("html", F.lit("</title>"), tags)).otherwise(F.col("html")))


def _twin_id() -> F.Column:
    return F.col("page_id") + 1_000_000_000


def twin_pages(pages: DataFrame, l1: str, l2: str) -> DataFrame:
    """Rows (twin_of, page_id, url, lang) of the planted translations of every third page (with lang) of l1 or l2."""
    src = pages.where(F.col("lang").isin(l1, l2) & (F.col("page_id") % 3 == 0))
    other = F.when(F.col("lang") == l1, l2).otherwise(l1)
    return src.select(F.col("page_id").alias("twin_of"), _twin_id().alias("page_id"), F.concat("url", F.lit("?lang="), other).alias("url"), other.alias("lang"))


def twin_zones(zones: DataFrame, pages: DataFrame, documents: DataFrame, l1: str, l2: str) -> DataFrame:
    """The zones of the planted translations: each word becomes the other language's word of equal frequency rank."""
    words = documents.where(F.col("lang").isin(l1, l2)).select("lang", F.explode(tokenize(F.col("text"))).alias("w")).groupBy("lang", "w").agg(F.count("*").alias("n"))
    ranks = words.select("lang", "w", (F.row_number().over(Window.partitionBy("lang").orderBy(F.desc("n"), "w")) - 1).alias("rank"))
    theirs = ranks.select(F.when(F.col("lang") == l1, l2).otherwise(l1).alias("lang"), "rank", F.col("w").alias("to"))
    sizes = theirs.groupBy("lang").agg(F.count("*").alias("size"))
    renamed = ranks.join(F.broadcast(sizes), "lang").withColumn("rank", (F.col("rank") % F.col("size")).cast("int")).join(theirs, ["lang", "rank"]).select("lang", "w", "to")
    src = pages.where(F.col("lang").isin(l1, l2) & (F.col("page_id") % 3 == 0)).select("page_id", "lang")
    tokens = zones.join(src, "page_id").select("page_id", "lang", "zone", F.posexplode(tokenize(F.col("text"))).alias("pos", "w")).join(renamed, ["lang", "w"], "left")
    texts = tokens.groupBy("page_id", "zone").agg(F.array_sort(F.collect_list(F.struct("pos", F.coalesce("to", "w").alias("w")))).alias("t"))
    return texts.select(_twin_id().alias("page_id"), "zone", F.array_join(F.col("t.w"), " ").alias("text"))


def planted_images(pages: DataFrame, own: F.Column | None = None, fewer: F.Column | None = None) -> DataFrame:
    """Pages with images: a logo on all, one of seven banners, and up to three photos of their own (one less where ``fewer``)."""
    key = F.col("page_id") if own is None else own
    first = F.lit(0) if fewer is None else F.when(fewer, 1).otherwise(0)
    numbers = F.filter(F.array(F.lit(0), F.lit(1), F.lit(2)), lambda k: (k < key % 4) & (k >= first))
    photos = F.array_join(F.transform(numbers, lambda k: F.concat(F.lit('<img src="/i/photo_'), key.cast("string"), F.lit("_"), k.cast("string"), F.lit('.jpg">'))), "")
    banner = F.concat(F.lit('<img alt="b" src="/i/banner_'), (key % 7).cast("string"), F.lit('.png?v=1">'))
    return pages.withColumn("html", F.concat("html", F.lit('<img src="/i/logo.png">'), banner, photos))


def dense_numbers(rows: DataFrame, key: str, width: int = 1 << 16) -> DataFrame:
    """Rows with n, their place from 0 in the order of the distinct integers ``key``: places within ranges of ``width`` keys, behind the
    counts of the ranges before. Only those counts pass one task."""
    ranged = rows.withColumn("_range", F.floor(F.col(key) / width))
    before = F.coalesce(F.sum("_size").over(Window.orderBy("_range").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    starts = ranged.groupBy("_range").agg(F.count("*").alias("_size")).select("_range", before.alias("_start"))
    place = F.row_number().over(Window.partitionBy("_range").orderBy(key)) - 1
    return ranged.join(starts, "_range").withColumn("n", F.col("_start") + place).drop("_range", "_start")


def link_graph(pages: DataFrame, twins: DataFrame, zones: DataFrame) -> DataFrame:
    """Rows (src, url, pos, dst, dst_id, anchor, context): every page points at three others, chosen by its dense number, and at
    its planted translation, which it calls by the language's code or name. ``zones`` are those of pages and twins."""
    n = dense_numbers(pages.select("page_id", "url"), "page_id").withColumnRenamed("n", "r")
    total = n.agg(F.count("*").alias("n"))
    chosen = F.posexplode(F.array((7 * F.col("r") + 1) % F.col("n"), (11 * F.col("r") + 3) % F.col("n"), (F.col("r") + 1) % F.col("n"))).alias("pos", "t")
    targets = n.crossJoin(F.broadcast(total)).select(F.col("page_id").alias("src"), "url", "r", chosen).where("r <> t").groupBy("src", "url", "t").agg(F.min("pos").alias("pos"))
    title = F.regexp_extract("html", r"(?is)<title[^>]*>(.*?)</title>", 1)
    named = n.join(pages.select("page_id", F.array_join(F.slice(F.split(F.trim(title), r"\s+"), 1, 3), " ").alias("anchor")), "page_id").select(F.col("r").alias("t"), F.col("page_id").alias("dst_id"), F.col("url").alias("dst"), "anchor")
    own = targets.join(named, "t").select("src", "url", "pos", "dst", "dst_id", "anchor")
    name = F.when(F.col("twin_of") % 2 == 0, F.col("lang")).otherwise(F.element_at(F.create_map(*[F.lit(x) for kv in NATIVE_NAMES.items() for x in kv]), F.col("lang")))
    across = twins.select(F.col("twin_of").alias("src"), F.lit(3).alias("pos"), F.col("url").alias("dst"), F.col("page_id").alias("dst_id"), name.alias("anchor")).join(n.select(F.col("page_id").alias("src"), "url"), "src")
    starts = zones.where("zone = 'text'").select(F.col("page_id").alias("dst_id"), F.array_join(F.slice(F.split(F.trim("text"), r"\s+"), 1, 10), " ").alias("start"))
    return own.unionByName(across).join(starts, "dst_id", "left").withColumn("context", F.concat_ws(" ", "anchor", "start")).drop("start")


def planted_twins(features: DataFrame, l1: str, l2: str) -> DataFrame:
    """Feature rows of planted translations of every third page of l1 or l2: on the same host, in the other language, every
    seventh without its last paragraph, one level deeper for every other one, and far off for every thirteenth."""
    src = features.where(F.col("lang").isin(l1, l2) & (F.col("page_id") % 3 == 0))
    short = (F.col("page_id") % 7 == 0) & (F.col("n_par") > 1)
    fp = F.when(short, F.slice("fp", 1, F.size("fp") - 1)).otherwise(F.col("fp"))
    fp = F.transform(fp, lambda x, i: F.when((x > 40) & (i % 3 == 0), x + 3).otherwise(x))
    depth = F.when(F.col("page_id") % 13 == 0, 4).otherwise(2 + F.floor(F.col("page_id") / 3) % 2)
    return src.select(
        (F.col("page_id") + 1_000_000_000).alias("page_id"), "host", F.when(F.col("lang") == l1, l2).otherwise(l1).alias("lang"), depth.cast("int").alias("depth"),
        (F.col("n_par") - short.cast("int")).alias("n_par"), (F.col("n_tok") - short.cast("int") * F.floor(F.col("n_tok") / F.col("n_par"))).alias("n_tok"), fp.alias("fp"), F.col("page_id").alias("twin_of"),
    )
