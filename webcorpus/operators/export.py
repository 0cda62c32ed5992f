"""Annotated export: one XML document per page with a header and typed paragraphs, and the way back."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def _escaped(c: Column) -> Column:
    for raw, name in (("&", "&amp;"), ("<", "&lt;"), (">", "&gt;"), ('"', "&quot;")):
        c = F.replace(c, F.lit(raw), F.lit(name))
    return c


def to_xml(blocks: DataFrame, header: DataFrame, id_col: str = "page_id") -> DataFrame:
    """Rows (id, xml). ``header`` holds the id and the metadata columns; blocks hold pos, text, type, crawlinfo, topic."""

    def attribute(name: str, value: Column) -> Column:
        return F.when(value.isNotNull(), F.concat(F.lit(f' {name}="'), _escaped(value), F.lit('"'))).otherwise("")

    topic = F.array_join(F.col("topic"), ";") if "topic" in blocks.columns else F.lit(None).cast("string")
    line = F.concat(F.lit("<p"), attribute("crawlinfo", F.col("crawlinfo")), attribute("type", F.col("type")), attribute("topic", topic), F.lit(">"), _escaped(F.col("text")), F.lit("</p>"))
    body = blocks.groupBy(id_col).agg(F.array_sort(F.collect_list(F.struct("pos", line.alias("x")))).alias("ps"))
    body = body.select(id_col, F.array_join(F.transform("ps", lambda p: p["x"]), "\n").alias("body"))
    fields = [c for c in header.columns if c != id_col]
    head = F.concat(F.lit("<header>"), *[F.concat(F.lit(f"<{c}>"), _escaped(F.coalesce(F.col(c).cast("string"), F.lit(""))), F.lit(f"</{c}>")) for c in fields], F.lit("</header>"))
    joined = header.select(id_col, head.alias("head")).join(body, id_col)
    return joined.select(id_col, F.concat(F.lit("<document>"), "head", F.lit("<body>\n"), "body", F.lit("\n</body></document>")).alias("xml"))


def from_exported(xml: DataFrame, id_col: str = "page_id") -> DataFrame:
    """Rows (id, pos, type, crawlinfo, topic, text) of exported documents; positions are counted anew."""
    schema = "header struct<dummy:string>, body struct<p:array<struct<_VALUE:string,_crawlinfo:string,_type:string,_topic:string>>>"
    parsed = xml.select(id_col, F.from_xml("xml", schema, {"rowTag": "document"}).alias("d"))
    rows = parsed.select(id_col, F.posexplode("d.body.p").alias("pos", "p"))
    topic = F.when(F.col("p._topic").isNotNull(), F.split("p._topic", ";"))
    return rows.select(id_col, "pos", F.col("p._type").alias("type"), F.col("p._crawlinfo").alias("crawlinfo"), topic.alias("topic"), F.col("p._VALUE").alias("text"))
