"""Samples with replacement of the ranked documents, the techniques on all samples in one job, and their averages."""

from __future__ import annotations

from math import exp

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from . import apriori, cube, matching, select

METHODS = ("replacement", "poisson", "without_replacement", "stratified", "top_slice")


def _hash(*parts) -> Column:
    """32 bits that every engine draws alike."""
    text = F.concat_ws("|", *[p.cast("string") if isinstance(p, Column) else F.lit(str(p)) for p in parts])
    return F.conv(F.substring(F.md5(text.cast("binary")), 1, 8), 16, 10).cast("long")


def draw(ranked: DataFrame, tau: int, size: int, seed: int = 42, m: int | None = None) -> DataFrame:
    """(sample_id, draw_id, doc_id): tau samples of size draws, each of the m ranked documents at every draw alike."""
    m = m if m is not None else ranked.count()
    spark = ranked.sparkSession
    if m == 0:
        return ranked.select(F.lit(1).alias("sample_id"), F.lit(1).alias("draw_id"), "doc_id").limit(0)
    ids = spark.range(tau * size).select((F.floor(F.col("id") / size) + 1).cast("int").alias("sample_id"), (F.col("id") % size + 1).cast("int").alias("draw_id"))
    drawn = ids.withColumn("rank", (_hash(seed, F.col("sample_id"), F.col("draw_id")) % m + 1).cast("int"))
    return drawn.join(ranked.select("rank", "doc_id"), "rank").select("sample_id", "draw_id", "doc_id")


def weights(draws: DataFrame) -> DataFrame:
    """(sample_id, doc_id, weight): how often a sample holds a document."""
    return draws.groupBy("sample_id", "doc_id").agg(F.count(F.lit(1)).alias("weight"))


def _spread(ranked: DataFrame, tau: int) -> DataFrame:
    return ranked.withColumn("sample_id", F.explode(F.sequence(F.lit(1), F.lit(tau))))


def sample(ranked: DataFrame, tau: int, size: int, seed: int = 42, method: str = "replacement", strata: str | None = None) -> DataFrame:
    """(sample_id, doc_id, weight) by any method.

    poisson: every document by itself, its weight the Poisson quantile (mean size / m) of its hash: no rank, no order, so it
    holds for any number of documents. without_replacement: the size lowest hashes. stratified: in every stratum its share
    of size, rounded up, by lowest hashes. top_slice: the first size ranks."""
    if method == "replacement":
        return weights(draw(ranked, tau, size, seed))
    each = _spread(ranked, tau).withColumn("h", _hash(seed, F.col("sample_id"), F.col("doc_id")))
    if method == "poisson":
        mean = size / max(1, ranked.count())
        steps, p, total = [], exp(-mean), 0.0
        for k in range(64):
            total += p
            steps.append(total)
            p = p * mean / (k + 1)
        u = (F.col("h") + 0.5) / float(2**32)
        weight = F.size(F.filter(F.array(*[F.lit(s) for s in steps]), lambda c: c < u)).cast("long")
        return each.withColumn("weight", weight).filter("weight > 0").select("sample_id", "doc_id", "weight")
    one = F.lit(1).cast("long").alias("weight")
    if method == "top_slice":
        return each.filter(F.col("rank") <= size).select("sample_id", "doc_id", one)
    order = [F.col("h"), F.col("doc_id")]
    if method == "without_replacement":
        return each.withColumn("n", F.row_number().over(Window.partitionBy("sample_id").orderBy(*order))).filter(F.col("n") <= size).select("sample_id", "doc_id", one)
    if method == "stratified":
        m = ranked.count()
        shares = ranked.groupBy(strata).agg(F.ceil(F.count(F.lit(1)) * size / max(m, 1)).alias("quota"))
        numbered = each.withColumn("n", F.row_number().over(Window.partitionBy("sample_id", strata).orderBy(*order)))
        return numbered.join(shares, strata).filter(F.col("n") <= F.col("quota")).select("sample_id", "doc_id", one)
    raise ValueError(f"unknown method {method}")


def keywords(tf: DataFrame, sampled: DataFrame, k: int, importance: str = "total_f", exclude=None, min_len: int = 1) -> DataFrame:
    """(sample_id, term, importance, rank): each sample's own keywords; a document drawn twice counts twice."""
    return select.top_keywords_by(tf.join(sampled, "doc_id"), "sample_id", k, importance, exclude, min_len, "weight")


def restricted(sampled: DataFrame, tf: DataFrame, k: int, exclude=None, min_len: int = 1) -> DataFrame:
    """(sample_id, doc_id, weight, term, v): the rows of each sample's documents and keywords."""
    kw = keywords(tf, sampled, k, exclude=exclude, min_len=min_len).select("sample_id", "term")
    return tf.join(sampled, "doc_id").join(kw, ["sample_id", "term"], "left_semi").select("sample_id", "doc_id", "weight", "term", F.col("f").alias("v"))


def run(sampled: DataFrame, tf: DataFrame, k: int, level: int, technique: str = "single", engine: str = "array", post: DataFrame | None = None, delta: int = 5, measure: str = "min_sum", min_support: float = 1, rho: DataFrame | None = None, query=None, corr_rule: str = "none", exclude=None, min_len: int = 1) -> DataFrame:
    """(sample_id, combo, level, score): the technique on all samples at once, the sample as one more key.

    min_support: of the score for single, of the documents (with their weights) for distance and correlation."""
    if engine not in (*(cube.ENGINES if technique == "single" else ("array",)), "apriori"):
        raise ValueError(f"the {technique} technique has no engine {engine} on samples")
    by, last = ("sample_id",), F.col("level") == level
    if technique == "distance":
        kw = keywords(tf, sampled, k, exclude=exclude, min_len=min_len).select("sample_id", "term")
        rows = post.join(sampled, "doc_id")
        if engine == "apriori":
            places = rows.join(kw, ["sample_id", "term"], "left_semi").select("sample_id", "doc_id", "weight", "term", F.col("pos").alias("v"))
            sets = apriori.near_sets(places, delta, min_support, level, corr_rule, rho, by=by, weight="weight")
            return sets.filter(last).select("sample_id", F.col("items").alias("combo"), "level", "score")
        cells = matching.distance(rows, kw, level, delta, by=["sample_id"], weight="weight", corr_rule=corr_rule, rho=rho)
        return cells.filter(F.col("n_docs") >= min_support).select("sample_id", "combo", "level", "score")
    vtab = restricted(sampled, tf, k, exclude, min_len)
    if technique == "correlation":
        if engine == "apriori":
            sets = apriori.correlated_sets(vtab, query, rho, min_support, level, by=by, weight="weight")
            return sets.filter(last).select("sample_id", F.col("items").alias("combo"), "level", "score")
        seen = cube.level(vtab, level, by=["sample_id"], weight="weight").filter(F.col("n_docs") >= min_support).select("sample_id", "combo", "level")
        scored = matching.correlation(seen.select("combo", "level").distinct(), query, rho, corr_rule="all_pairs" if corr_rule == "none" else corr_rule)
        return seen.join(scored.select("combo", "score"), "combo").select("sample_id", "combo", "level", "score")
    if engine == "apriori":
        sets = apriori.frequent_sets(vtab, min_support, level, measure, corr_rule, rho, by=by, weight="weight")
        return sets.filter(last).select("sample_id", F.col("items").alias("combo"), "level", F.col("support").alias("score"))
    cells = cube.level(vtab, level, measure, engine=engine, by=["sample_id"], weight="weight", corr_rule=corr_rule, rho=rho)
    return cells.filter(F.col("score") >= min_support).select("sample_id", "combo", "level", "score")


def combine(per_sample: DataFrame, averaging: str = "present", tau: int | None = None, scale: float = 1.0) -> DataFrame:
    """(combo, level, score, n_samples): mean over the samples that hold a set, or over all tau; scale: times d / size."""
    if averaging == "all" and not tau:
        raise ValueError("averaging over all samples needs their number")
    score = F.avg("score") if averaging == "present" else F.sum("score") / float(tau)
    return per_sample.groupBy("combo", "level").agg(F.round(score * scale, 6).alias("score"), F.countDistinct("sample_id").alias("n_samples"))


def inclusion_probability(m, draws):
    """1 - (1 - 1/m) ** draws, of numbers or of columns."""
    if isinstance(m, Column) or isinstance(draws, Column):
        return 1 - F.pow(1 - 1 / m, draws)
    return 1 - (1 - 1 / m) ** draws


def adaptive(ranked: DataFrame, tf: DataFrame, k: int, level: int, most: int, size: int, gain: float = 0.01, seed: int = 42, step: int = 2, **options) -> tuple[DataFrame, int]:
    """Draws step samples at a time until their new sets are less than gain of all found; returns the cells and the samples used."""
    found, used = None, 0
    m = ranked.count()
    while used < most:
        used = min(most, used + step)
        cells = run(weights(draw(ranked, used, size, seed, m)), tf, k, level, **options)
        n = cells.select("combo").distinct().count()
        if found is not None and n - found <= gain * max(1, n):
            break
        found = n
    return cells, used
