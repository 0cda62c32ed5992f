"""The frontier: politeness, choice of the next batch, and crawl rounds over an offline page universe."""

from __future__ import annotations

from dataclasses import dataclass
from itertools import count

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from webcorpus.functions.text import host_of


@dataclass(frozen=True)
class CrawlConfig:
    mode: str = "mono"
    langs: tuple[str, ...] = ("en",)
    per_host: int = 20
    batch: int = 200
    max_attempts: int = 3
    revisit: str = "1 day"
    harvesters: int = 8
    excluded_ext: tuple[str, ...] = ("pdf", "jpg", "png", "zip")
    order: str = "score"
    t1: float = 5.0
    t2: int = 3
    c: float = 1e6
    rest: int = 0


def preset(mode: str, langs: tuple[str, ...] | None = None, **overrides) -> CrawlConfig:
    """The two workflows: ``mono`` collects pages of one language; ``bi`` also orders links to translations first and pairs pages."""
    if mode not in ("mono", "bi"):
        raise ValueError("mode is mono or bi")
    langs = langs or (("en",) if mode == "mono" else ("en", "de"))
    if len(langs) != (1 if mode == "mono" else 2):
        raise ValueError("mono takes one language, bi takes two")
    return CrawlConfig(**({"mode": mode, "langs": langs, "c": 0.0 if mode == "mono" else 1e6} | overrides))


def seed_frontier(urls: DataFrame, score: float = 1.0) -> DataFrame:
    return urls.select("url").where(F.col("url").isNotNull()).dropDuplicates(["url"]).select("url", host_of(F.col("url")).alias("host"), F.lit(score).alias("score"), F.lit(0).alias("arrived"))


def allowed_doc_type(frontier: DataFrame, excluded: tuple[str, ...]) -> DataFrame:
    ext = F.lower(F.regexp_extract("url", r"\.([A-Za-z0-9]+)(?:[?#].*)?$", 1))
    return frontier.where(~ext.isin(list(excluded)))


def robots_allowed(frontier: DataFrame, rules: DataFrame) -> DataFrame:
    """Rules are (host, prefix, allow); the longest matching prefix decides, allow wins ties, no rule allows."""
    path = F.coalesce(F.nullif(F.regexp_extract("url", r"^[a-z]+://[^/?#]+([^#]*)", 1), F.lit("")), F.lit("/"))
    hits = frontier.withColumn("_path", path).join(rules, "host").where(F.col("_path").startswith(F.col("prefix")))
    verdict = hits.groupBy("url").agg(F.max_by("allow", F.struct(F.length("prefix"), F.col("allow").cast("int"))).alias("_ok"))
    return frontier.join(verdict, "url", "left").where(F.coalesce("_ok", F.lit(True))).drop("_ok")


def politeness(frontier: DataFrame, log: DataFrame, now, revisit: str, max_attempts: int, key: str = "host") -> DataFrame:
    """Keys whose last fetch is older than the interval and whose failed attempts stay below the limit.

    ``log`` holds (key, ts, failed); ``now`` is a timestamp column.
    """
    seen = log.groupBy(key).agg(F.max("ts").alias("last_ts"), F.count_if("failed").alias("failures"))
    rows = frontier.join(seen, key, "left")
    rested = F.col("last_ts").isNull() | (F.col("last_ts") + F.expr(f"INTERVAL {revisit}") <= now)
    return rows.where(rested & (F.coalesce("failures", F.lit(0)) < max_attempts))


def cap_per_host(frontier: DataFrame, k: int, order: str = "score") -> DataFrame:
    by = [F.desc("score"), F.col("url")] if order == "score" else [F.col("arrived"), F.col("url")]
    return frontier.withColumn("_n", F.row_number().over(Window.partitionBy("host").orderBy(*by))).where(F.col("_n") <= k).drop("_n")


def select_batch(frontier: DataFrame, cfg: CrawlConfig) -> DataFrame:
    by = [F.desc("score"), F.col("url")] if cfg.order == "score" else [F.col("arrived"), F.col("url")]
    return cap_per_host(allowed_doc_type(frontier, cfg.excluded_ext), cfg.per_host, cfg.order).orderBy(*by).limit(cfg.batch)


def crawl(seeds: DataFrame, universe: DataFrame, links: DataFrame, cfg: CrawlConfig, rounds: int | None, store, rules: DataFrame | None = None) -> DataFrame:
    """Rows (url, round, relevant) in the order of the rounds; without ``rounds``, until no address is left.

    ``universe`` holds (url, relevant, ...); ``links`` (url, dst, score) is the scored link table of all pages, read only for
    fetched ones. ``store(df, name)`` writes a table and gives it back: one cut of the lineage per round.
    Addresses that the robots ``rules`` (host, prefix, allow) forbid never enter the frontier; a host fetched in a round rests for the
    ``cfg.rest`` rounds behind it, and a round in which all hosts rest fetches nothing.
    """
    allowed = (lambda f: f) if rules is None else (lambda f: robots_allowed(f, rules))
    frontier, done = store(allowed(seed_frontier(seeds)), "frontier"), None
    for r in count(1) if rounds is None else range(1, rounds + 1):
        ready = frontier
        if cfg.rest and done is not None:
            resting = done.where(F.col("round") >= r - cfg.rest).select(host_of(F.col("url")).alias("host")).distinct()
            ready = frontier.join(resting, "host", "left_anti").select(*frontier.columns)
        batch = select_batch(ready, cfg)
        if done is not None and batch.isEmpty():
            if cfg.rest and not allowed_doc_type(frontier, cfg.excluded_ext).isEmpty():
                continue
            break
        # harvesters: parallel fetchers, each with hosts of its own
        fetched = batch.repartition(cfg.harvesters, "host").join(universe, "url").select("url", F.lit(r).alias("round"), "relevant")
        done = store(fetched if done is None else done.unionByName(fetched), "fetched")
        new = done.where(F.col("round") == r).join(links, "url").groupBy(F.col("dst").alias("url")).agg(F.max("score").alias("score"))
        new = allowed(new.select("url", host_of(F.col("url")).alias("host"), "score", F.lit(r).alias("arrived"))).select(*frontier.columns)
        tried = batch.select("url")
        rest = frontier.join(tried, "url", "left_anti").unionByName(new).join(done.select("url"), "url", "left_anti")
        frontier = store(rest.groupBy("url", "host").agg(F.max("score").alias("score"), F.min("arrived").alias("arrived")), "frontier")
    return done


def harvest_curve(done: DataFrame) -> DataFrame:
    """Rows (round, fetched, kept, rate): cumulative."""
    per = done.groupBy("round").agg(F.count("*").alias("f"), F.count_if("relevant").alias("k"))
    upto = Window.orderBy("round").rowsBetween(Window.unboundedPreceding, 0)
    out = per.select("round", F.sum("f").over(upto).alias("fetched"), F.sum("k").over(upto).alias("kept"))
    return out.withColumn("rate", F.round(F.col("kept") / F.col("fetched"), 6))
