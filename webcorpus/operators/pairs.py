"""Detection of parallel pages: features, fingerprints, shared assets with a density threshold, and a structure classifier."""

from __future__ import annotations

from math import log

from pyspark.ml import Pipeline
from pyspark.ml.classification import LinearSVC
from pyspark.ml.feature import PolynomialExpansion, SQLTransformer, VectorAssembler
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from webcorpus.functions.text import host_of, url_depth, word_count

# Codes of the fingerprint.
TYPE_CODES = {"title": -2, "heading": -3, "listitem": -4}
TOPIC_CODE = -5

# ---------------------------------------------------------------- features


def paragraph_codes(kind: Column, has_topic: Column, length: Column, coarse: bool = False) -> Column:
    """The integers of one paragraph: type, topic, length in characters (or its binary order, if coarse)."""
    size = F.floor(F.log2(length + 1)).cast("int") if coarse else length.cast("int")
    code = F.lit(None).cast("int")
    for name, value in TYPE_CODES.items():
        code = F.when(kind == name, value).otherwise(code)
    return F.filter(F.array(code, F.when(has_topic, TOPIC_CODE), size), lambda x: x.isNotNull())


def page_features(blocks: DataFrame, pages: DataFrame, coarse: bool = False, topic: bool = True) -> DataFrame:
    """Rows (page_id, host, lang, depth, n_par, n_tok, fp) from the paragraphs without a mark."""
    has_topic = F.col("topic").isNotNull() if topic and "topic" in blocks.columns else F.lit(False)
    codes = paragraph_codes(F.col("type"), has_topic, F.length("text"), coarse)
    main = blocks.where(F.col("crawlinfo").isNull())
    per = main.groupBy("page_id").agg(F.count("*").cast("int").alias("n_par"), F.sum(word_count(F.col("text"))).alias("n_tok"), F.array_sort(F.collect_list(F.struct("pos", codes.alias("c")))).alias("_f"))
    per = per.select("page_id", "n_par", "n_tok", F.flatten(F.transform("_f", lambda x: x["c"])).alias("fp"))
    lang = pages["lang"] if "lang" in pages.columns else F.regexp_extract("html", r'(?i)<html[^>]*\slang="([^"]*)"', 1)
    depth = pages["depth"] if "depth" in pages.columns else url_depth(F.col("url"))
    return pages.select("page_id", host_of(F.col("url")).alias("host"), lang.alias("lang"), depth.alias("depth")).join(per, "page_id")


def candidate_pairs(features: DataFrame, l1: str, l2: str, max_depth_gap: int = 1, site: bool = True, r_par: float | None = None, cols: tuple[str, ...] = ("n_par", "n_tok", "fp")) -> DataFrame:
    """Pairs (a in l1, b in l2) of one site whose depths differ by at most the gap, by equi-join on site and depth.

    With ``r_par`` the join is also on classes of the number of paragraphs, and only pairs that can pass that ratio meet; a large site
    is then many keys.
    """
    a = features.where(F.col("lang") == l1)
    if r_par is not None:
        own = F.floor(F.log("n_par") / -log(r_par)).cast("int")
        a = a.withColumn("_p", F.explode(F.sequence(own - 1, own + 1)))
        features = features.withColumn("_p", own)
    b = features.where(F.col("lang") == l2).withColumn("_d", F.explode(F.sequence(F.col("depth") - max_depth_gap, F.col("depth") + max_depth_gap)))
    cond = F.col("a.depth") == F.col("b._d")
    if r_par is not None:
        cond = cond & (F.col("a._p") == F.col("b._p")) & (F.least("a.n_par", "b.n_par") / F.greatest("a.n_par", "b.n_par") > r_par)
    if site:
        cond = cond & (F.col("a.host") == F.col("b.host"))
    names = [F.col(f"{s}.{c}").alias(f"{c}_{s}") for c in cols for s in "ab"]
    return a.alias("a").join(b.alias("b"), cond).select(F.col("a.page_id").alias("a"), F.col("b.page_id").alias("b"), F.col("a.host").alias("host"), *names)


def ratio(x: str, y: str) -> Column:
    return F.coalesce(F.least(x, y) / F.greatest(x, y), F.lit(1.0))


def ratio_filter(pairs: DataFrame, r_par: float = 0.6, r_tok: float = 0.6) -> DataFrame:
    return pairs.where((ratio("n_par_a", "n_par_b") > r_par) & (ratio("n_tok_a", "n_tok_b") > r_tok))


# ---------------------------------------------------------------- assets


def asset_lists(pages: DataFrame, kind: str = "img") -> DataFrame:
    """Rows (page_id, asset), distinct: the last path part of image sources or of link targets."""
    pattern = {"img": r'(?i)<img\s[^>]*src="([^"]*)"', "href": r'(?i)<a\s[^>]*href="([^"]*)"'}[kind]
    found = pages.select("page_id", F.explode(F.array_distinct(F.regexp_extract_all("html", F.lit(pattern), F.lit(1)))).alias("u"))
    return found.select("page_id", F.regexp_extract(F.regexp_replace("u", r"[?#].*$", ""), r"([^/]*)$", 1).alias("asset")).where("asset <> ''").distinct()


def asset_frequency(assets: DataFrame) -> DataFrame:
    return assets.groupBy("asset").agg(F.count_distinct("page_id").alias("freq"))


def histogram(freqs: DataFrame) -> DataFrame:
    return freqs.groupBy("freq").agg(F.count("*").alias("assets"))


def bandwidth(hist: DataFrame) -> DataFrame:
    """One row (h, total): the normal-reference bandwidth with the median absolute deviation as its robust scale."""
    total = hist.agg(F.sum("assets").alias("total"))

    def middle(rows: DataFrame, value: str, name: str) -> DataFrame:
        upto = F.sum("assets").over(Window.orderBy(value))
        place = rows.groupBy(value).agg(F.sum("assets").alias("assets")).withColumn("upto", upto).crossJoin(total)
        low = F.min(F.when(F.col("upto") * 2 >= F.col("total"), F.col(value)))
        high = F.min(F.when(F.col("upto") * 2 > F.col("total"), F.col(value)))
        return place.agg(((low + high) / 2).alias(name))

    med = middle(hist, "freq", "med")
    mad = middle(hist.crossJoin(med).withColumn("dev", F.abs(F.col("freq") - F.col("med"))), "dev", "mad")
    mean = F.sum(F.col("freq") * F.col("assets")) / F.sum("assets")
    spread = F.sqrt(F.sum(F.col("freq") * F.col("freq") * F.col("assets")) / F.sum("assets") - mean * mean)
    plain = hist.agg(spread.alias("sd"))
    sigma = F.when(F.col("mad") > 0, F.col("mad") / 0.6745).when(F.col("sd") > 0, F.col("sd")).otherwise(None)
    h = F.coalesce(sigma * F.pow(F.lit(4.0) / (3 * F.col("total")), F.lit(0.2)), F.lit(1.0))
    return mad.crossJoin(plain).crossJoin(total).select(h.alias("h"), "total")


def density(hist: DataFrame, h: DataFrame | None = None, window: float = 8.0) -> DataFrame:
    """Rows (x, density) at the whole frequencies within ``window`` bandwidths (and one step more) of one that occurs.

    The kernel is cut there: at eight bandwidths it is below 2e-14 of its height. So the work is distinct frequencies times window,
    whatever the largest frequency; points with no row have density 0.
    """
    params = bandwidth(hist) if h is None else h
    reach = (F.ceil(F.col("h") * window) + 1).cast("long")
    # params is one row
    near = hist.crossJoin(F.broadcast(params)).withColumn("x", F.explode(F.sequence(F.greatest(F.col("freq") - reach, F.lit(1).cast("long")), F.col("freq") + reach)))
    z = (F.col("x") - F.col("freq")) / F.col("h")
    kernel = F.when(F.abs(z) <= window, F.col("assets") * F.exp(-z * z / 2)).otherwise(0.0)
    return near.groupBy("x").agg((F.sum(kernel) / F.max(F.col("total") * F.col("h") * F.sqrt(2 * F.pi()))).alias("density")).withColumn("x", F.col("x").cast("int"))


def valley_threshold(dens: DataFrame) -> DataFrame:
    """One row (threshold): the first local minimum right of the highest point; null if there is none."""
    w = Window.orderBy("x")
    d = dens.withColumns({"before": F.lag("density").over(w), "after": F.lead("density").over(w)})
    mode = dens.agg(F.min_by("x", F.struct(-F.col("density"), F.col("x"))).alias("mode"))
    low = (F.col("x") > F.col("mode")) & (F.col("density") < F.col("before")) & (F.col("density") <= F.col("after"))
    return d.crossJoin(F.broadcast(mode)).agg(F.min(F.when(low, F.col("x"))).alias("threshold"))


def classify_assets(freqs: DataFrame, n_pages: DataFrame, threshold: DataFrame | None, max_share_num: int = 1, max_share_den: int = 10) -> DataFrame:
    """Rows (asset, freq, critical). ``n_pages`` and ``threshold`` are single rows; no threshold leaves the cap alone."""
    rows = freqs.crossJoin(F.broadcast(n_pages))
    ok = F.col("freq") * max_share_den <= F.col("n_pages") * max_share_num
    if threshold is not None:
        rows = rows.crossJoin(F.broadcast(threshold))
        ok = ok & (F.col("threshold").isNull() | (F.col("freq") <= F.col("threshold")))
    return rows.select("asset", "freq", ok.alias("critical"))


def asset_jaccard(pairs: DataFrame, assets: DataFrame) -> DataFrame:
    """Pairs with the shared number and the Jaccard coefficient of their asset sets."""
    size = assets.groupBy("page_id").agg(F.count("*").alias("n"))
    left = assets.select(F.col("page_id").alias("a"), "asset")
    right = assets.select(F.col("page_id").alias("b"), "asset")
    shared = pairs.join(left, "a").join(right, ["b", "asset"]).groupBy("a", "b").agg(F.count("*").alias("shared"))
    out = shared.join(size.withColumnsRenamed({"page_id": "a", "n": "n_a"}), "a").join(size.withColumnsRenamed({"page_id": "b", "n": "n_b"}), "b")
    return out.select("a", "b", "shared", (F.col("shared") / (F.col("n_a") + F.col("n_b") - F.col("shared"))).alias("jaccard"))


def pairs_by_assets(pairs: DataFrame, critical: DataFrame, r_par: float = 0.6, r_tok: float = 0.6, j_min: float = 0.5) -> DataFrame:
    """Pairs that pass both size ratios and share enough critical assets."""
    passing = ratio_filter(pairs, r_par, r_tok)
    return asset_jaccard(passing.select("a", "b"), critical).where(F.col("jaccard") > j_min)


# ---------------------------------------------------------------- structure


def encoded(fp: Column) -> Column:
    """A fingerprint as a string with one character per integer, for the built-in edit distance.

    Codes and lengths map to distinct code points below the surrogates; longer lengths share the last one.
    """
    return F.array_join(F.transform(fp, lambda x: F.decode(F.unhex(F.lpad(F.hex(F.least(x + 64, F.lit(0xD7FF)).cast("long")), 4, "0")), "UTF-16BE")), "")


def structure_vector(pairs: DataFrame) -> DataFrame:
    """Pairs with f_len, f_par and f_edit: ratios of fingerprint lengths and paragraphs, edit distance by the longer one."""
    longest = F.greatest(F.size("fp_a"), F.size("fp_b"), F.lit(1))
    edit = F.levenshtein(encoded(F.col("fp_a")), encoded(F.col("fp_b"))) / longest
    return pairs.withColumns({"f_len": F.least(F.size("fp_a"), F.size("fp_b")) / longest, "f_par": ratio("n_par_a", "n_par_b"), "f_edit": edit})


def train_pair_svm(examples: DataFrame, degree: int = 2, c: float = 1.0, max_iter: int = 60):
    """A soft-margin classifier with a polynomial kernel, as its explicit map: monomials up to ``degree`` of the three features.

    Each monomial is scaled by the root of its multinomial coefficient (with the constant feature taken in), so that inner products
    are the kernel's; degree 1 is the linear control.
    """
    from math import factorial

    def scale(powers: tuple[int, ...]) -> float:
        rest = degree - sum(powers)
        out = factorial(degree) / factorial(rest)
        for p in powers:
            out /= factorial(p)
        return out**0.5

    # PolynomialExpansion lists x, x^2, y, xy, y^2, z, ... : powers of the earlier features run fastest
    def expansion(n: int, left: int) -> list[tuple[int, ...]]:
        if n == 0:
            return [()]
        out: list[tuple[int, ...]] = []
        for last in range(left + 1):
            out += [(*p, last) for p in expansion(n - 1, left - last)]
        return out

    powers = [p for p in expansion(3, degree) if any(p)]
    from pyspark.ml.feature import ElementwiseProduct
    from pyspark.ml.linalg import Vectors

    rows = examples.count()
    # every step of the fit is a pass over the examples: no more tasks a pass than their number is worth
    examples = examples.coalesce(max(1, -(-rows // 50_000)))
    stages = [
        SQLTransformer(statement="SELECT *, cast(f_len as double) f1, cast(f_par as double) f2, cast(f_edit as double) f3 FROM __THIS__"),
        VectorAssembler(inputCols=["f1", "f2", "f3"], outputCol="raw"),
        PolynomialExpansion(degree=degree, inputCol="raw", outputCol="poly"),
        ElementwiseProduct(scalingVec=Vectors.dense([scale(p) for p in powers]), inputCol="poly", outputCol="features"),
        LinearSVC(featuresCol="features", labelCol="label", regParam=1.0 / (c * max(1, rows)), standardization=False, maxIter=max_iter),
    ]
    return Pipeline(stages=stages).fit(examples)


def pairs_by_structure(model, pairs: DataFrame) -> DataFrame:
    return model.transform(pairs).where("prediction = 1").select("a", "b")


def detect_pairs(by_assets: DataFrame, by_structure: DataFrame, methods: tuple[str, ...] = ("assets", "structure")) -> DataFrame:
    """The union: structure adds the pairs that the assets didn't find."""
    first = by_assets.select("a", "b").distinct().withColumn("method", F.lit("assets"))
    more = by_structure.select("a", "b").distinct().join(first, ["a", "b"], "left_anti").withColumn("method", F.lit("structure"))
    if methods == ("assets",):
        return first
    if methods == ("structure",):
        return by_structure.select("a", "b").distinct().withColumn("method", F.lit("structure"))
    return first.unionByName(more)


def mutual_best(pairs: DataFrame, score: str, descending: bool = True) -> DataFrame:
    """One-to-one resolution: the pairs (a, b) that are the best of both sides, ties to the smaller id."""
    by = F.desc(score) if descending else F.asc(score)
    best = lambda own, other: F.row_number().over(Window.partitionBy(own).orderBy(by, other))
    return pairs.withColumns({"_of_a": best("a", "b"), "_of_b": best("b", "a")}).where("_of_a = 1 AND _of_b = 1").drop("_of_a", "_of_b")


def search_svm(examples: DataFrame, degrees: tuple[int, ...] = (1, 2, 3), costs: tuple[float, ...] = (0.1, 1.0, 10.0), folds: int = 3, key: str = "host", max_iter: int = 60) -> DataFrame:
    """Rows (degree, c, hits, found, truths) of a grid, by cross-validation with folds of whole sites."""
    out = []
    fold = F.pmod(F.crc32(F.concat(F.lit("fold"), F.col(key))), F.lit(folds))
    for degree in degrees:
        for c in costs:
            for k in range(folds):
                rest = examples.where(fold != k)
                if rest.select("label").distinct().count() < 2:
                    continue
                told = train_pair_svm(rest, degree, c, max_iter).transform(examples.where(fold == k))
                out.append((degree, c, *told.agg(*(F.count_if(F.expr(x)) for x in ("prediction = 1 AND label = 1", "prediction = 1", "label = 1"))).head()))
    rows = examples.sparkSession.createDataFrame(out, "degree int, c double, hits long, found long, truths long")
    return rows.groupBy("degree", "c").agg(*(F.sum(x).alias(x) for x in ("hits", "found", "truths")))
