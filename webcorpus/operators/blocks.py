"""Pages to typed paragraphs, and the marks of boilerplate.

All expressions are native; the neighbours that the boilerplate rules look at are read inside a page's array, before it
is exploded, so no window and no shuffle is needed.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from webcorpus.functions.text import normalize_spaces, unescape_entities, word_count

#: Control characters that stand for marks while the other tags are removed: block start, end of its name, link start and end.
OPEN, NAMED, LINK, UNLINK = "\x01", "\x02", "\x03", "\x04"
SCRIPT = r"(?is)<script[^>]*>.*?</script>"
STYLE = r"(?is)<style[^>]*>.*?</style>"
COMMENT = r"(?s)<!--.*?-->"
BLOCK = r"(?i)<(p|h[1-6]|li|title|footer|div)(?:\s[^>]*)?>"
BREAK = r"(?i)</?(?:p|h[1-6]|li|title|footer|div|br|ul|ol|nav|article|body|head|html|meta)(?:\s[^>]*)?/?>"
LINK_START, LINK_END, ANY_TAG = r"(?i)<a(?:\s[^>]*)?>", r"(?i)</a>", r"(?s)<[^>]*>"
#: Lines that a sentence aligner can't use.
NOTICE = r"(?i)(©|copyright|all rights reserved|licen[cs]e|cookie|disclaimer)"

BOILERPLATE, OUT_OF_LANGUAGE = "boilerplate", "ooi-lang"


def page_metadata(html: Column) -> Column:
    """Title, language and named meta entries as a map; entries that are missing are left out."""
    title = F.regexp_extract(html, r"(?is)<title[^>]*>(.*?)</title>", 1)
    lang = F.regexp_extract(html, r"(?i)<html[^>]*\slang=\"([^\"]*)\"", 1)
    names = F.regexp_extract_all(html, F.lit(r'(?i)<meta\s+name="([^"]*)"\s+content="[^"]*"'), F.lit(1))
    values = F.regexp_extract_all(html, F.lit(r'(?i)<meta\s+name="[^"]*"\s+content="([^"]*)"'), F.lit(1))
    own = F.map_from_arrays(F.array(F.lit("title"), F.lit("lang")), F.array(unescape_entities(title), lang))
    named = F.map_from_arrays(F.transform(F.array_distinct(names), lambda n: F.concat(F.lit("meta:"), F.lower(n))), F.slice(values, F.lit(1), F.size(F.array_distinct(names))))
    return F.map_filter(F.map_concat(own, named), lambda _, v: v != "")


def block_array(html: Column) -> Column:
    """array<struct<tag, text, words, link_words>> of a page's non-empty blocks, in order."""
    for pattern in (SCRIPT, STYLE, COMMENT):
        html = F.regexp_replace(html, pattern, "")
    html = F.regexp_replace(html, BLOCK, OPEN + "$1" + NAMED)
    html = F.regexp_replace(html, BREAK, OPEN + NAMED)
    html = F.regexp_replace(html, LINK_START, " " + LINK)
    html = F.regexp_replace(html, LINK_END, UNLINK + " ")
    html = F.regexp_replace(html, ANY_TAG, "")

    def block(piece: Column) -> Column:
        tag = F.lower(F.substring_index(piece, NAMED, 1))
        body = F.when(F.contains(piece, F.lit(NAMED)), F.substring_index(piece, NAMED, -1)).otherwise(piece)
        linked = F.array_join(F.regexp_extract_all(body, F.lit(f"{LINK}([^{UNLINK}]*)"), F.lit(1)), " ")
        clean = normalize_spaces(unescape_entities(F.translate(body, LINK + UNLINK, "")))
        return F.struct(tag.alias("tag"), clean.alias("text"), word_count(clean).alias("words"), word_count(normalize_spaces(linked)).alias("link_words"))

    pieces = F.transform(F.split(html, OPEN), block)
    return F.filter(pieces, lambda b: b["text"] != "")


def _typed(tag: Column) -> Column:
    return F.when(tag == "title", "title").when(tag.rlike("^h[1-6]$"), "heading").when(tag == "li", "listitem")


def _framed(cur: Column, prev: Column, nxt: Column) -> Column:
    """Shallow rules on words and link density of a block and its neighbours (cut-offs of the published classifier)."""
    # The cut-offs below.
    density = lambda b: F.coalesce(b["link_words"] / b["words"], F.lit(0.0))
    words = lambda b: F.coalesce(b["words"], F.lit(0))
    calm_before = density(prev) <= 0.555556
    short = F.when(calm_before, (words(cur) <= 16) & (words(nxt) <= 15) & (words(prev) <= 4)).otherwise((words(cur) <= 40) & (words(nxt) <= 17))
    return (density(cur) > 0.333333) | short


def segment(pages: DataFrame, strategy: str = "frame", min_words: int = 5) -> DataFrame:
    """Rows (page_id, pos, type, crawlinfo, text, words, link_words), marked but never dropped.

    ``frame`` marks what surrounds the content; ``alignment`` also marks short pieces and notices.
    """
    if strategy not in ("frame", "alignment"):
        raise ValueError("strategy is frame or alignment")
    # a generator, so that the optimiser can't inline the parsing into every look at a neighbour
    arrays = pages.select("page_id", F.explode(F.array(block_array(F.col("html")))).alias("_b"))
    at = lambda i: F.get("_b", i)
    marked = F.transform(
        "_b",
        lambda b, i: F.struct(
            b["text"].alias("text"), b["words"].alias("words"), b["link_words"].alias("link_words"), b["tag"].alias("tag"), (_framed(b, at(i - 1), at(i + 1)) & (b["tag"] != "title") & ~b["tag"].rlike("^h[1-6]$")).alias("bad")
        ),
    )
    rows = arrays.select("page_id", F.posexplode(marked).alias("pos", "b")).select("page_id", "pos", "b.*")
    bad = F.col("bad")
    if strategy == "alignment":
        bad = bad | ((F.col("words") < min_words) & _typed(F.col("tag")).isNull()) | F.col("text").rlike(NOTICE)
    return rows.select("page_id", "pos", _typed(F.col("tag")).alias("type"), F.when(bad, BOILERPLATE).alias("crawlinfo"), "text", "words", "link_words", "tag")


def main_content(blocks: DataFrame) -> DataFrame:
    return blocks.where(F.col("crawlinfo").isNull())


def lines_as_blocks(docs: DataFrame) -> DataFrame:
    """Documents without markup: each non-empty line is a paragraph of (doc_id, pos, text)."""
    lines = docs.select("doc_id", "lang", F.posexplode(F.split("text", "\n")).alias("pos", "text"))
    return lines.where(F.trim("text") != "")


def container_truth(pages: DataFrame) -> DataFrame:
    """Words of good text (inside the article element) per page; the marker itself never looks at containers."""
    article = F.regexp_extract("html", r"(?is)<article[^>]*>(.*?)(?:</article>|$)", 1)
    return pages.select("page_id", article.alias("article"))


def main_text(pages: DataFrame, blocks: DataFrame) -> DataFrame:
    """The given columns of pages and ``text``, the main content with a line per paragraph; pages without any go."""
    body = main_content(blocks).groupBy("page_id").agg(F.array_sort(F.collect_list(F.struct("pos", "text"))).alias("_b"))
    return pages.join(body.select("page_id", F.array_join(F.col("_b.text"), "\n").alias("text")), "page_id")
