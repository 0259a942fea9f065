"""Best documents for a query, and the keywords of these."""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..schemas import settle

SCORERS = ("tf_sum", "tf_idf", "bm25", "coverage")
IMPORTANCE = ("total_f", "doc_freq", "tf_idf", "max_f")


def _numbered(scored: DataFrame, d: int | None, order: list | None = None) -> DataFrame:
    """First d rows by score, then id, with their rank; the window sees d rows only. d None: all rows, dealt out by ranges of
    the order, each numbered by itself and moved on by the rows of the ranges before it."""
    order = order or [F.col("score").desc(), F.col("doc_id").asc()]
    if d is not None:
        return scored.orderBy(*order).limit(d).withColumn("rank", F.row_number().over(Window.orderBy(*order)))
    ranged = settle(scored.repartitionByRange(*order).withColumn("_range", F.spark_partition_id()), "ranked-ranges")
    sums = ranged.groupBy("_range").agg(F.count(F.lit(1)).alias("_n"))  # a row for each range
    before = F.coalesce(F.sum("_n").over(Window.orderBy("_range").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    inside = ranged.withColumn("_place", F.row_number().over(Window.partitionBy("_range").orderBy(*order)))
    numbered = inside.join(sums.select("_range", before.alias("_before")), "_range")
    return numbered.withColumn("rank", F.col("_before") + F.col("_place")).drop("_range", "_place", "_before")


def rank_documents(tf: DataFrame, query: Iterable[str] | None, d: int | None, scorer: str = "tf_sum", match: str = "any", n_docs: int | None = None, k1: float = 1.2, b: float = 0.75) -> DataFrame:
    """(doc_id, score, rank) of the d best documents; d None: of all that match (rank is then a long). query None: by all their words.

    tf may be restricted to the query's terms, save for bm25, which needs document lengths. n_docs: documents of the
    collection, for tf_idf and bm25. Scores that are real numbers are rounded to 6 digits before they are compared."""
    if query is None:
        return _numbered(tf.groupBy("doc_id").agg(F.sum("f").cast("double").alias("score")), d)
    terms = list(dict.fromkeys(query))
    hits = tf.filter(F.col("term").isin(terms))
    if scorer in ("tf_idf", "bm25"):
        n_docs = n_docs if n_docs is not None else tf.select("doc_id").distinct().count()
        df = hits.groupBy("term").agg(F.count(F.lit(1)).alias("df"))  # a row for each query term
        hits = hits.join(df, "term")
    if scorer == "tf_sum":
        score = F.sum("f").cast("double")
    elif scorer == "tf_idf":
        score = F.round(F.sum(F.col("f") * F.log(F.lit(float(n_docs)) / F.col("df"))), 6)
    elif scorer == "bm25":
        lengths = tf.groupBy("doc_id").agg(F.sum("f").alias("dl"))
        mean = lengths.agg(F.avg("dl")).first()[0] or 1.0
        hits = hits.join(lengths, "doc_id")
        idf = F.log(1 + (n_docs - F.col("df") + 0.5) / (F.col("df") + 0.5))
        score = F.round(F.sum(idf * F.col("f") * (k1 + 1) / (F.col("f") + k1 * (1 - b + b * F.col("dl") / mean))), 6)
    elif scorer == "coverage":
        score = F.count(F.lit(1)).cast("double")
    else:
        raise ValueError(f"unknown scorer {scorer}")
    grouped = hits.groupBy("doc_id").agg(score.alias("score"), F.count(F.lit(1)).alias("met"), F.sum("f").alias("total"))
    if match == "all":
        grouped = grouped.filter(F.col("met") == len(terms))
    if scorer != "coverage":
        return _numbered(grouped.select("doc_id", "score"), d)
    order = [F.col("met").desc(), F.col("total").desc(), F.col("doc_id").asc()]
    return _numbered(grouped, d, order).select("doc_id", "score", "rank")


def _importance(how: str, weight: str | None = None):
    f = F.col("f") if weight is None else F.col("f") * F.col(weight)
    one = F.lit(1) if weight is None else F.col(weight)
    return {"total_f": F.sum(f), "doc_freq": F.sum(one), "max_f": F.max("f"), "tf_idf": F.sum(f)}[how].cast("double")


def _candidates(tf: DataFrame, exclude, min_len: int, stop_terms) -> DataFrame:
    gone = [*(exclude or ()), *(stop_terms or ())]
    tf = tf.filter(~F.col("term").isin(gone)) if gone else tf
    return tf.filter(F.length("term") >= min_len) if min_len > 1 else tf


def top_keywords(tf_hat: DataFrame, k: int, importance: str = "total_f", exclude: Iterable[str] | None = None, min_len: int = 1, stop_terms: Iterable[str] | None = None, collection: DataFrame | None = None, n_docs: int | None = None) -> DataFrame:
    """(term, importance, rank) of the k most important terms. tf_idf: total frequency here times ln(n / df) in the collection."""
    each = _candidates(tf_hat, exclude, min_len, stop_terms).groupBy("term").agg(_importance(importance).alias("importance"))
    if importance == "tf_idf":
        if collection is None:
            raise ValueError("tf_idf needs the collection")
        n_docs = n_docs if n_docs is not None else collection.select("doc_id").distinct().count()
        df = collection.join(each.select("term"), "term", "left_semi").groupBy("term").agg(F.count(F.lit(1)).alias("df"))
        each = each.join(df, "term").select("term", F.round(F.col("importance") * F.log(F.lit(float(n_docs)) / F.col("df")), 6).alias("importance"))
    order = [F.col("importance").desc(), F.col("term").asc()]
    return each.orderBy(*order).limit(k).withColumn("rank", F.row_number().over(Window.orderBy(*order)))


def top_keywords_by(tf_hat: DataFrame, by: str, k: int, importance: str = "total_f", exclude: Iterable[str] | None = None, min_len: int = 1, weight: str | None = None) -> DataFrame:
    """(by, term, importance, rank): the k most important terms of every group."""
    each = _candidates(tf_hat, exclude, min_len, None).groupBy(by, "term").agg(_importance(importance, weight).alias("importance"))
    order = Window.partitionBy(by).orderBy(F.col("importance").desc(), F.col("term").asc())
    return each.withColumn("rank", F.row_number().over(order)).filter(F.col("rank") <= k)
