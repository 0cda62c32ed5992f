"""Character n-gram naive Bayes language identification of pages and paragraphs, in joins and aggregates.

The model is a table (lang, gram, logp) of bounded size (``top`` grams per language) plus a floor per language; it is
broadcast behind that bound.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from webcorpus.operators.blocks import BOILERPLATE, OUT_OF_LANGUAGE


def _gram_list(text: str, n: tuple[int, ...]):
    padded = F.concat(F.lit(" "), F.regexp_replace(F.lower(F.col(text)), r"[^\p{L}]+", " "), F.lit(" "))
    # a look-ahead meets every position once; cutting by position would scan the text from its start each time
    lists = [F.regexp_extract_all(padded, F.lit(f"(?s)(?=(.{{{size}}}))"), F.lit(1)) for size in n]
    return F.filter(F.concat(*lists), lambda g: F.trim(g) != "")


def grams(rows: DataFrame, keys: list[str], text: str = "text", n: tuple[int, ...] = (1, 2, 3)) -> DataFrame:
    """Rows (keys, gram, k): n-grams of the lower-cased text with a space at both ends, and how often each occurs."""
    return rows.select(*keys, F.explode(_gram_list(text, n)).alias("gram")).groupBy(*keys, "gram").agg(F.count("*").alias("k"))


def train_language_model(docs: DataFrame, n: tuple[int, ...] = (1, 2, 3), top: int = 2000, alpha: float = 1.0) -> DataFrame:
    """Rows (lang, gram, logp): smoothed log-probabilities of the most frequent grams; gram '' holds the floor."""
    counts = grams(docs.where(F.col("lang").isNotNull() & F.col("text").isNotNull()), ["lang"], n=n)
    total = F.sum("k").over(Window.partitionBy("lang"))
    place = F.row_number().over(Window.partitionBy("lang").orderBy(F.desc("k"), "gram"))
    kept = counts.withColumn("total", total).withColumn("place", place).where(F.col("place") <= top)
    scale = F.col("total") + alpha * top
    known = kept.select("lang", "gram", F.log((F.col("k") + alpha) / scale).alias("logp"))
    floor = kept.groupBy("lang").agg(F.max("total").alias("total")).select("lang", F.lit("").alias("gram"), F.log(F.lit(alpha) / scale).alias("logp"))
    return known.union(floor)


def identify(rows: DataFrame, model: DataFrame, keys: list[str], text: str = "text", n: tuple[int, ...] = (1, 2, 3)) -> DataFrame:
    """Rows (keys, lang_pred, margin): the best language and how far it leads the next; no letters gives null."""
    floors = F.broadcast(model.where("gram = ''").select("lang", F.col("logp").alias("floor")))
    gains = model.where("gram <> ''").join(floors, "lang").select("gram", F.struct("lang", (F.col("logp") - F.col("floor")).alias("gain")).alias("g"))
    base = model.where("gram = ''").agg(F.array_sort(F.collect_list(F.struct("lang", F.col("logp").alias("floor")))).alias("floors"))
    # one row per gram with all its languages, so that a text's grams meet the model once and are summed where they are
    gains = gains.groupBy("gram").agg(F.collect_list("g").alias("gains"))
    lists = rows.select(*keys, _gram_list(text, n).alias("_grams"))
    seen = lists.select(*keys, F.size("_grams").alias("_size"), F.explode("_grams").alias("gram")).join(F.broadcast(gains), "gram", "left")
    won = seen.select(*keys, "_size", F.explode_outer("gains").alias("g")).groupBy(*keys, "_size", F.col("g.lang").alias("lang")).agg(F.sum("g.gain").alias("gain"))
    per = won.groupBy(*keys, "_size").agg(F.map_from_entries(F.collect_list(F.when(F.col("lang").isNotNull(), F.struct("lang", "gain")))).alias("won"))
    score = lambda f: F.struct((-F.round(F.col("_size") * f["floor"] + F.coalesce(F.get(F.map_values(F.map_filter("won", lambda k, _: k == f["lang"])), F.lit(0)), F.lit(0.0)), 6)).alias("s"), f["lang"].alias("lang"))
    best = per.crossJoin(F.broadcast(base)).select(*keys, F.array_sort(F.transform("floors", score)).alias("_b"))
    margin = F.coalesce(F.get("_b", F.lit(1))["s"] - F.get("_b", F.lit(0))["s"], F.lit(0.0))
    out = best.select(*keys, F.get("_b", F.lit(0))["lang"].alias("lang_pred"), margin.alias("margin"))
    return rows.select(*keys).join(out, keys, "left")


# Frequent function words.
STOPWORDS = {
    "en": "the of and to in is that for it with as was on are this from by be at".split(),
    "de": "der die und in den von zu das mit sich des auf ist im dem nicht ein eine als".split(),
    "fr": "de la le et les des en un du une que est pour qui dans par plus pas au sur".split(),
    "es": "de la que el en y a los del se las por un para con no una su al".split(),
}


def identify_by_stopwords(rows: DataFrame, keys: list[str], text: str = "text") -> DataFrame:
    """Control: the language with most stop words, ties by name."""
    tokens = F.split(F.lower(F.col(text)), r"[^\p{L}]+")

    def votes(words: list[str]):
        return -F.size(F.filter(tokens, lambda w: w.isin(words)))

    ranked = F.array(*[F.struct(votes(words).alias("v"), F.lit(lang).alias("lang")) for lang, words in STOPWORDS.items()])
    return rows.select(*keys, F.array_min(ranked)["lang"].alias("lang_pred"))


def train_library_model(docs: DataFrame, features: int = 1 << 16):
    """The ML library's multinomial naive Bayes over counts of hashed character trigrams; the model's size is languages x ``features``."""
    from pyspark.ml import Pipeline
    from pyspark.ml.classification import NaiveBayes
    from pyspark.ml.feature import HashingTF, IndexToString, StringIndexer

    labels = StringIndexer(inputCol="lang", outputCol="label", stringOrderType="alphabetAsc").fit(docs.where(F.col("lang").isNotNull()))
    back = IndexToString(inputCol="prediction", outputCol="lang_pred", labels=labels.labels)
    bayes = Pipeline(stages=[HashingTF(inputCol="_grams", outputCol="_counts", numFeatures=features), NaiveBayes(featuresCol="_counts")])
    fitted = bayes.fit(_trigram_lists(labels.transform(docs.where(F.col("lang").isNotNull()))))
    return fitted, back


def _trigram_lists(rows: DataFrame, text: str = "text") -> DataFrame:
    padded = F.concat(F.lit(" "), F.regexp_replace(F.lower(F.coalesce(text, F.lit(""))), r"[^\p{L}]+", " "), F.lit(" "))
    return rows.withColumn("_grams", F.regexp_extract_all(padded, F.lit("(?s)(?=(.{3}))"), F.lit(1)))


def identify_by_library(model, rows: DataFrame, keys: list[str]) -> DataFrame:
    """Rows (keys, lang_pred); texts without a letter get the language with the most training texts."""
    fitted, back = model
    return back.transform(fitted.transform(_trigram_lists(rows))).select(*keys, "lang_pred")


def filter_targeted(pages: DataFrame, langs: list[str]) -> DataFrame:
    return pages.where(F.col("lang_pred").isin(langs))


def mark_out_of_language(blocks: DataFrame, marks: DataFrame, page_langs: DataFrame, id_col: str = "page_id", min_chars: int = 20) -> DataFrame:
    """Blocks whose paragraph language differs from the page's get the mark, unless they already have one or are short."""
    joined = blocks.join(marks.select(id_col, "pos", F.col("lang_pred").alias("_p")), [id_col, "pos"], "left").join(page_langs.select(id_col, F.col("lang_pred").alias("_page")), id_col, "left")
    foreign = (F.length("text") >= min_chars) & F.col("_p").isNotNull() & (F.col("_p") != F.col("_page"))
    mark = F.when(F.col("crawlinfo") == BOILERPLATE, BOILERPLATE).when(foreign, OUT_OF_LANGUAGE)
    return joined.withColumn("crawlinfo", mark).drop("_p", "_page")
