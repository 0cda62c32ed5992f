"""Named queries of the surrounding operators: scans, joins, aggregates, windows, sets, scalars, sessions."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from webcorpus.sources.tables import table

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def query(sql: str):
    def register(f):
        QUERIES[f.__name__] = f
        ORACLES[f.__name__] = sql
        return f

    return register


# ---------------------------------------------------------------- scans: (columns, condition) per table
SCANS = {
    "region": ("r_name", "r_regionkey >= 1"),
    "nation": ("n_name", "n_regionkey = 1"),
    "customer": ("c_mktsegment", "c_acctbal > 100"),
    "supplier": ("s_nationkey", "s_acctbal > 0"),
    "part": ("p_brand", "p_size > 10"),
    "orders": ("o_orderstatus", "o_totalprice > 1000"),
    "lineitem": ("l_returnflag", "l_quantity >= 25"),
    "events": ("event_type", "value > 5"),
    "documents": ("lang", "n_chars > 100"),
    "embeddings": ("label", "vec_id >= 0"),
    "pages": ("page_id % 10", "page_id >= 5"),
    "benchmark": ("item_id % 4", "item_id >= 0"),
    "labels": ("quality", "toxic = 0"),
    "conversations": ("role", "turn >= 1"),
}


def _scan(name: str, key: str, condition: str):
    def run(spark, sf_dir):
        return table(spark, sf_dir, name).where(condition).groupBy(F.expr(key).alias("k")).agg(F.count("*").alias("n"))

    run.__name__ = f"op_scan_{name}"
    return run


for _name, (_key, _condition) in SCANS.items():
    query(f"SELECT {_key} AS k, count(*) AS n FROM {_name} WHERE {_condition} GROUP BY 1")(_scan(_name, _key, _condition))


@query("SELECT l_orderkey, l_linenumber, CASE WHEN l_discount > 0.05 THEN 'high' ELSE 'low' END AS band FROM lineitem WHERE l_quantity BETWEEN 10 AND 12 AND l_returnflag IN ('A', 'R') AND l_linestatus LIKE '%O%' AND l_returnflag IS NOT DISTINCT FROM 'R'")
def op_filter_predicates(spark, sf_dir):
    c = F.col
    rows = table(spark, sf_dir, "lineitem").where(c("l_quantity").between(10, 12) & c("l_returnflag").isin("A", "R") & c("l_linestatus").like("%O%") & c("l_returnflag").eqNullSafe("R"))
    return rows.select("l_orderkey", "l_linenumber", F.when(c("l_discount") > 0.05, "high").otherwise("low").alias("band"))


# ---------------------------------------------------------------- joins


@query("SELECT r_name, count(*) AS customers FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY r_name")
def op_join_broadcast(spark, sf_dir):
    # nations and regions: tables of fixed size
    nation, region = (F.broadcast(table(spark, sf_dir, t)) for t in ("nation", "region"))
    joined = table(spark, sf_dir, "customer").join(nation, F.col("c_nationkey") == F.col("n_nationkey")).join(region, F.col("n_regionkey") == F.col("r_regionkey"))
    return joined.groupBy("r_name").agg(F.count("*").alias("customers"))


@query("SELECT o_orderpriority, count(*) AS lines FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1")
def op_join_sortmerge(spark, sf_dir):
    o, l = table(spark, sf_dir, "orders"), table(spark, sf_dir, "lineitem")
    return o.hint("merge").join(l, F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_orderpriority").agg(F.count("*").alias("lines"))


@query("SELECT p_brand, count(*) AS lines FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY 1")
def op_join_shuffle_hash(spark, sf_dir):
    p = table(spark, sf_dir, "part").hint("shuffle_hash")
    return table(spark, sf_dir, "lineitem").join(p, F.col("l_partkey") == F.col("p_partkey")).groupBy("p_brand").agg(F.count("*").alias("lines"))


@query("SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders)")
def op_join_semi(spark, sf_dir):
    return table(spark, sf_dir, "customer").join(table(spark, sf_dir, "orders"), F.col("c_custkey") == F.col("o_custkey"), "left_semi").select("c_custkey")


@query("SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)")
def op_join_anti(spark, sf_dir):
    return table(spark, sf_dir, "customer").join(table(spark, sf_dir, "orders"), F.col("c_custkey") == F.col("o_custkey"), "left_anti").select("c_custkey")


@query("SELECT lang, quality, count(*) AS n FROM documents FULL JOIN labels USING (doc_id) GROUP BY ALL")
def op_join_full_outer(spark, sf_dir):
    return table(spark, sf_dir, "documents").join(table(spark, sf_dir, "labels"), "doc_id", "full").groupBy("lang", "quality").agg(F.count("*").alias("n"))


@query("SELECT b, count(*) AS n FROM lineitem JOIN (SELECT DISTINCT p_size AS b FROM part WHERE p_size <= 5) ON l_quantity >= b * 8 AND l_quantity < b * 8 + 4 GROUP BY b")
def op_join_theta(spark, sf_dir):
    bands = F.broadcast(table(spark, sf_dir, "part").where("p_size <= 5").select(F.col("p_size").alias("b")).distinct())  # five rows at most
    return table(spark, sf_dir, "lineitem").join(bands, (F.col("l_quantity") >= F.col("b") * 8) & (F.col("l_quantity") < F.col("b") * 8 + 4)).groupBy("b").agg(F.count("*").alias("n"))


@query("SELECT a.event_id AS error_id, b.event_id AS click_id FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts >= a.ts AND b.ts < a.ts + INTERVAL 30 MINUTE WHERE a.event_type = 'error' AND b.event_type = 'click'")
def op_join_interval(spark, sf_dir):
    """Range join by time buckets: a click looks into its own bucket and the one before."""
    e = table(spark, sf_dir, "events").withColumn("slot", F.floor(F.unix_timestamp("ts") / 1800))
    a = e.where("event_type = 'error'").select("user_id", "slot", F.col("event_id").alias("error_id"), F.col("ts").alias("t0"))
    b = e.where("event_type = 'click'").select("user_id", F.explode(F.array(F.col("slot"), F.col("slot") - 1)).alias("slot"), F.col("event_id").alias("click_id"), "ts")
    return a.join(b, ["user_id", "slot"]).where("ts >= t0 AND ts < t0 + INTERVAL 30 MINUTES").select("error_id", "click_id")


@query("SELECT p.event_id, v.event_id AS view_id FROM (SELECT * FROM events WHERE event_type = 'purchase') p ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'view') v ON p.user_id = v.user_id AND p.ts >= v.ts")
def op_join_asof(spark, sf_dir):
    """The latest view at or before each purchase: one window over both, no join."""
    e = table(spark, sf_dir, "events").where("event_type IN ('view', 'purchase')")
    w = Window.partitionBy("user_id").orderBy("ts", F.expr("event_type = 'purchase'")).rowsBetween(Window.unboundedPreceding, 0)
    seen = e.withColumn("view_id", F.last(F.when(F.col("event_type") == "view", F.col("event_id")), ignorenulls=True).over(w))
    return seen.where("event_type = 'purchase'").select("event_id", "view_id")


# ---------------------------------------------------------------- aggregates


@query("SELECT l_returnflag, l_linestatus, count(*) AS n, round(sum(l_quantity), 2) AS qty, round(avg(l_extendedprice), 2) AS price, min(l_discount) AS low, max(l_discount) AS high, arg_max(l_orderkey, (l_extendedprice, l_orderkey)) AS dearest FROM lineitem GROUP BY ALL")
def op_agg_basic(spark, sf_dir):
    c = F.col
    return table(spark, sf_dir, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(
        F.count("*").alias("n"), F.round(F.sum(c("l_quantity")), 2).alias("qty"), F.round(F.avg("l_extendedprice"), 2).alias("price"), F.min("l_discount").alias("low"), F.max("l_discount").alias("high"), F.max_by("l_orderkey", F.struct("l_extendedprice", "l_orderkey")).alias("dearest")
    )


@query("SELECT l_returnflag, count(DISTINCT l_partkey) AS parts, count(DISTINCT l_suppkey) AS suppliers FROM lineitem GROUP BY 1")
def op_agg_distinct(spark, sf_dir):
    return table(spark, sf_dir, "lineitem").groupBy("l_returnflag").agg(F.count_distinct("l_partkey").alias("parts"), F.count_distinct("l_suppkey").alias("suppliers"))


@query("SELECT l_returnflag, l_linestatus, count(*) AS n, grouping_id(l_returnflag, l_linestatus) AS g FROM lineitem GROUP BY ROLLUP (l_returnflag, l_linestatus)")
def op_rollup(spark, sf_dir):
    return table(spark, sf_dir, "lineitem").rollup("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.grouping_id().alias("g"))


@query("SELECT l_returnflag, l_linestatus, count(*) AS n, grouping_id(l_returnflag, l_linestatus) AS g FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
def op_cube(spark, sf_dir):
    return table(spark, sf_dir, "lineitem").cube("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.grouping_id().alias("g"))


@query("SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())")
def op_grouping_sets(spark, sf_dir):
    return spark.sql("SELECT l_returnflag, l_linestatus, count(*) AS n FROM {t} GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())", t=table(spark, sf_dir, "lineitem"))


@query("SELECT source, count(*) FILTER (lang = 'en') AS en, count(*) FILTER (lang = 'de') AS de, count(*) FILTER (lang = 'fr') AS fr, count(*) FILTER (lang = 'es') AS es FROM documents GROUP BY source")
def op_pivot(spark, sf_dir):
    langs = ["en", "de", "fr", "es"]
    return table(spark, sf_dir, "documents").groupBy("source").pivot("lang", langs).agg(F.count(F.lit(1))).na.fill(0, langs)


@query("SELECT lang, quantile_cont(n_chars, 0.5) AS median, quantile_cont(n_chars, 0.9) AS p90 FROM documents GROUP BY lang")
def op_percentile(spark, sf_dir):
    return table(spark, sf_dir, "documents").groupBy("lang").agg(F.percentile("n_chars", F.lit(0.5)).alias("median"), F.percentile("n_chars", F.lit(0.9)).alias("p90"))


# ---------------------------------------------------------------- windows and order


@query("SELECT o_orderkey, row_number() OVER w AS rn, dense_rank() OVER (PARTITION BY o_custkey ORDER BY o_orderstatus) AS dr, ntile(3) OVER w AS tile FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)")
def op_window_rank(spark, sf_dir):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    d = Window.partitionBy("o_custkey").orderBy("o_orderstatus")
    return table(spark, sf_dir, "orders").select("o_orderkey", F.row_number().over(w).alias("rn"), F.dense_rank().over(d).alias("dr"), F.ntile(3).over(w).alias("tile"))


@query("SELECT event_id, lag(event_id) OVER w AS before, lead(event_id) OVER w AS after FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def op_window_analytic(spark, sf_dir):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return table(spark, sf_dir, "events").select("event_id", F.lag("event_id").over(w).alias("before"), F.lead("event_id").over(w).alias("after"))


@query("SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS last3, count(*) OVER (PARTITION BY user_id ORDER BY epoch(ts)::BIGINT RANGE BETWEEN 3600 PRECEDING AND CURRENT ROW) AS hour FROM (SELECT event_id, user_id, date_trunc('second', ts) AS ts FROM events)")
def op_window_frames(spark, sf_dir):
    e = table(spark, sf_dir, "events").withColumn("ts", F.date_trunc("second", "ts"))
    rows = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-2, 0)
    hour = Window.partitionBy("user_id").orderBy(F.unix_timestamp("ts")).rangeBetween(-3600, 0)
    return e.select("event_id", F.count("*").over(rows).alias("last3"), F.count("*").over(hour).alias("hour"))


@query("SELECT l_orderkey, l_linenumber, l_extendedprice FROM lineitem ORDER BY l_extendedprice DESC, l_orderkey, l_linenumber LIMIT 20")
def op_topk_global(spark, sf_dir):
    return table(spark, sf_dir, "lineitem").orderBy(F.desc("l_extendedprice"), "l_orderkey", "l_linenumber").limit(20).select("l_orderkey", "l_linenumber", "l_extendedprice")


@query("SELECT host, page_id FROM (SELECT regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) AS host, page_id, row_number() OVER (PARTITION BY host ORDER BY length(html) DESC, page_id) AS k FROM pages) WHERE k <= 3")
def op_topk_group(spark, sf_dir):
    p = table(spark, sf_dir, "pages").select(F.regexp_extract("url", r"^[a-z]+://([^/?#]+)", 1).alias("host"), "page_id", F.length("html").alias("size"))
    return p.withColumn("k", F.row_number().over(Window.partitionBy("host").orderBy(F.desc("size"), "page_id"))).where("k <= 3").select("host", "page_id")


@query("SELECT page_id FROM pages ORDER BY page_id LIMIT 10 OFFSET 20")
def op_offset(spark, sf_dir):
    return table(spark, sf_dir, "pages").orderBy("page_id").offset(20).limit(10).select("page_id")


# ---------------------------------------------------------------- sets


@query("SELECT c_nationkey AS k FROM customer UNION SELECT s_nationkey FROM supplier")
def op_union(spark, sf_dir):
    return table(spark, sf_dir, "customer").select(F.col("c_nationkey").alias("k")).union(table(spark, sf_dir, "supplier").select("s_nationkey")).distinct()


@query("SELECT c_nationkey AS k FROM customer INTERSECT ALL SELECT s_nationkey FROM supplier")
def op_intersect_all(spark, sf_dir):
    return table(spark, sf_dir, "customer").select(F.col("c_nationkey").alias("k")).intersectAll(table(spark, sf_dir, "supplier").select("s_nationkey"))


@query("SELECT c_nationkey AS k FROM customer EXCEPT ALL SELECT s_nationkey FROM supplier")
def op_except_all(spark, sf_dir):
    return table(spark, sf_dir, "customer").select(F.col("c_nationkey").alias("k")).exceptAll(table(spark, sf_dir, "supplier").select("s_nationkey"))


# ---------------------------------------------------------------- scalars, arrays, maps


@query("SELECT p_partkey, upper(p_name) AS u, length(p_name) AS n, substr(p_name, 1, 3) AS head, split_part(p_name, ' ', 1) AS first, levenshtein(p_name, p_type) AS d, md5(p_name) AS h FROM part")
def op_strings(spark, sf_dir):
    return table(spark, sf_dir, "part").select("p_partkey", F.upper("p_name").alias("u"), F.length("p_name").cast("long").alias("n"), F.substring("p_name", 1, 3).alias("head"), F.split_part("p_name", F.lit(" "), F.lit(1)).alias("first"), F.levenshtein("p_name", "p_type").cast("long").alias("d"), F.md5("p_name").alias("h"))


@query("SELECT o_orderkey, year(o_orderdate) AS y, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS m, date_diff('day', DATE '1992-01-01', o_orderdate::DATE) AS days, strftime(o_orderdate + INTERVAL 3 DAY, '%Y-%m-%d') AS due FROM orders")
def op_dates(spark, sf_dir):
    d = F.col("o_orderdate")
    return table(spark, sf_dir, "orders").select("o_orderkey", F.year(d).cast("long").alias("y"), F.date_format(F.date_trunc("month", d), "yyyy-MM-dd").alias("m"), F.date_diff(d.cast("date"), F.lit("1992-01-01").cast("date")).cast("long").alias("days"), F.date_format(d + F.expr("INTERVAL 3 DAYS"), "yyyy-MM-dd").alias("due"))


@query("SELECT vec_id, len(embedding) AS n, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE)), 4) AS sq FROM embeddings")
def op_arrays(spark, sf_dir):
    sq = F.aggregate(F.transform("embedding", lambda x: x.cast("double") * x.cast("double")), F.lit(0.0), lambda a, x: a + x)
    return table(spark, sf_dir, "embeddings").select("vec_id", F.size("embedding").cast("long").alias("n"), F.round(sq, 4).alias("sq"))


@query("SELECT event_id, (props->>'$.k')::BIGINT AS k FROM events")
def op_json(spark, sf_dir):
    return table(spark, sf_dir, "events").select("event_id", F.from_json("props", "k long")["k"].alias("k"))


# ---------------------------------------------------------------- time windows


@query("SELECT user_id, count(*) AS n, min(ts) AS t0 FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM (SELECT *, CASE WHEN ts >= lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 6 HOUR OR lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) IS NULL THEN 1 ELSE 0 END AS fresh FROM events)) GROUP BY user_id, s")
def op_session(spark, sf_dir):
    e = table(spark, sf_dir, "events")
    return e.groupBy("user_id", F.session_window("ts", "6 hours").alias("s")).agg(F.count("*").alias("n"), F.min("ts").alias("t0")).select("user_id", "n", "t0")


@query("SELECT date_trunc('day', ts) AS day, event_type, count(*) AS n FROM events GROUP BY ALL")
def op_tumbling(spark, sf_dir):
    return table(spark, sf_dir, "events").groupBy(F.window("ts", "1 day").alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").alias("day"), "event_type", "n")


@query("SELECT t AS start, count(*) AS n FROM (SELECT unnest([date_trunc('day', ts), date_trunc('day', ts) - INTERVAL 1 DAY]) AS t FROM events) GROUP BY t")
def op_sliding(spark, sf_dir):
    return table(spark, sf_dir, "events").groupBy(F.window("ts", "2 days", "1 day").alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "n")
