"""Correlation of term frequencies over the whole collection, from sums gathered in one pass."""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

BIG = "decimal(38,0)"


def _restricted(tf: DataFrame, terms) -> DataFrame:
    if terms is None:
        return tf
    if isinstance(terms, DataFrame):
        return tf.join(terms.select("term"), "term", "left_semi")
    return tf.filter(F.col("term").isin(list(terms)))


def totals(tf: DataFrame, terms=None) -> DataFrame:
    """(term, s): frequencies added up over all documents."""
    return _restricted(tf, terms).groupBy("term").agg(F.sum(F.col("f").cast(BIG)).cast(BIG).alias("s"))


def _pairs(tf: DataFrame) -> DataFrame:
    """(term_a, term_b, fa, fb) of each document, term_a <= term_b: arrays of a document's kept terms, spread twice."""
    rows = tf.groupBy("doc_id").agg(F.sort_array(F.collect_list(F.struct("term", "f"))).alias("t"))
    first = rows.select("t", F.posexplode("t").alias("i", "a"))
    both = first.select("a", F.explode(F.slice("t", F.col("i") + 1, F.size("t"))).alias("b"))
    return both.select(F.col("a.term").alias("term_a"), F.col("b.term").alias("term_b"), F.col("a.f").alias("fa"), F.col("b.f").alias("fb"))


def products(tf: DataFrame, terms=None) -> DataFrame:
    """(term_a, term_b, q): lower triangle with its diagonal, pairs that occur together only."""
    return one_pass(tf, terms).select("term_a", "term_b", "q")


def one_pass(tf: DataFrame, terms=None) -> DataFrame:
    """(term_a, term_b, q, s): products, and on the diagonal the totals, from one scan and one aggregation."""
    product = F.col("fa").cast("decimal(18,0)") * F.col("fb").cast("decimal(18,0)")
    diagonal = F.when(F.col("term_a") == F.col("term_b"), F.col("fa").cast("decimal(18,0)"))
    return _pairs(_restricted(tf, terms)).groupBy("term_a", "term_b").agg(F.sum(product).cast(BIG).alias("q"), F.sum(diagonal).cast(BIG).alias("s"))


def rho_expr(n: Column, q: Column, la: Column, lb: Column, qa: Column, qb: Column) -> Column:
    """Exact integer numerator and variances, one division at the end; null where a variance is 0."""
    n = n.cast(BIG)
    root = lambda qq, ll: F.sqrt((n * qq - ll * ll).cast("double"))
    return F.try_divide((n * q - la * lb).cast("double"), root(qa, la) * root(qb, lb))


def rho(n: int, moments: DataFrame) -> DataFrame:
    """(term_a, term_b, rho, positive) for term_a < term_b of one_pass(). positive: the exact test on the numerator."""
    diag = moments.filter("term_a = term_b").select(F.col("term_a").alias("term"), F.col("q").alias("qq"), F.col("s").alias("l"))
    a, b = diag.select(F.col("term").alias("term_a"), F.col("qq").alias("qa"), F.col("l").alias("la")), diag.select(F.col("term").alias("term_b"), F.col("qq").alias("qb"), F.col("l").alias("lb"))
    pairs = moments.filter("term_a < term_b").select("term_a", "term_b", "q").join(a, "term_a").join(b, "term_b")
    count = F.lit(n).cast(BIG)
    value = rho_expr(count, F.col("q"), F.col("la"), F.col("lb"), F.col("qa"), F.col("qb"))
    return pairs.select("term_a", "term_b", value.alias("rho"), (value.isNotNull() & (count * F.col("q") - F.col("la") * F.col("lb") > 0)).alias("positive"))


def table(tf: DataFrame, n: int, min_df: int, every: bool = False) -> DataFrame:
    """Correlations of all pairs that occur together, for terms in at least min_df documents: an offline job.

    A document makes a pair of each two of its kept terms, so min_df must keep rare terms out; every allows all of them, for
    small collections."""
    if min_df < 2 and not every:
        raise ValueError("min_df below 2 keeps every term, and pairs grow with the square of a document's terms; say every=True for a small collection")
    common = tf.groupBy("term").agg(F.count(F.lit(1)).alias("df")).filter(F.col("df") >= min_df)
    return rho(n, one_pass(tf, common))


def table_for(tf: DataFrame, n: int, terms) -> DataFrame:
    """Correlations of the given terms only; pairs that never meet are included, from their totals alone."""
    moments = one_pass(tf, terms)
    diag = moments.filter("term_a = term_b").select(F.col("term_a").alias("term"))
    every = diag.select(F.col("term").alias("term_a")).join(diag.select(F.col("term").alias("term_b")), F.col("term_a") < F.col("term_b"))  # k * k rows
    met = moments.filter("term_a < term_b").select("term_a", "term_b", "q")
    full = every.join(met, ["term_a", "term_b"], "left").select("term_a", "term_b", F.coalesce("q", F.lit(0).cast(BIG)).alias("q"), F.lit(None).cast(BIG).alias("s"))
    return rho(n, full.unionByName(moments.filter("term_a = term_b")))


def merge(a: DataFrame, b: DataFrame) -> DataFrame:
    """one_pass() of the union of two sets of documents without common ids."""
    return a.unionByName(b).groupBy("term_a", "term_b").agg(F.sum("q").cast(BIG).alias("q"), F.sum("s").cast(BIG).alias("s"))


def dense_check(tf: DataFrame, ids: DataFrame, a: str, b: str) -> DataFrame:
    """The same number from zero-filled vectors and Spark's own corr."""
    f = lambda t, name: tf.filter(F.col("term") == t).select("doc_id", F.col("f").alias(name))
    filled = ids.select("doc_id").join(f(a, "x"), "doc_id", "left").join(f(b, "y"), "doc_id", "left").fillna(0, ["x", "y"])
    return filled.agg(F.corr("x", "y").alias("rho")).select(F.lit(a).alias("term_a"), F.lit(b).alias("term_b"), "rho")


def mirrored(table: DataFrame) -> DataFrame:
    """(x, y, rho) both ways round, and nothing on the diagonal."""
    one = table.select(F.col("term_a").alias("x"), F.col("term_b").alias("y"), "rho")
    return one.unionByName(table.select(F.col("term_b").alias("x"), F.col("term_a").alias("y"), "rho"))


def valid_pairs(table: DataFrame, min_rho: float = 0.0) -> DataFrame:
    """(term_a, term_b) with a correlation above min_rho; at 0 the exact test decides."""
    kept = table.filter("positive") if min_rho == 0.0 and "positive" in table.columns else table.filter(F.col("rho") > min_rho)
    return kept.select("term_a", "term_b")


def valid_sets(combos: DataFrame, table: DataFrame, rule: str = "all_pairs", min_rho: float = 0.0) -> DataFrame:
    """Rows of combos (column combo, terms ascending) that the rule accepts. Sets of one term have no pair and are valid."""
    if rule == "none":
        return combos
    distinct = combos.select("combo").distinct()
    spread = distinct.select("combo", F.posexplode("combo").alias("i", "term_a")).select("combo", "term_a", F.explode(F.slice("combo", F.col("i") + 2, F.size("combo"))).alias("term_b"))
    ok = spread.join(table, ["term_a", "term_b"], "left")
    positive = F.coalesce(F.col("positive") if min_rho == 0.0 and "positive" in table.columns else F.col("rho") > min_rho, F.lit(False))
    if rule == "all_pairs":
        passed = ok.groupBy("combo").agg(F.min(positive).alias("ok"))
    elif rule == "any":
        passed = ok.groupBy("combo").agg(F.max(positive).alias("ok"))
    elif rule == "mean":
        passed = ok.groupBy("combo").agg((F.round(F.avg("rho"), 9) > min_rho).alias("ok"))
    else:
        raise ValueError(f"unknown rule {rule}")
    good = passed.filter("ok").select("combo")
    single = combos.filter(F.size("combo") == 1)
    return combos.join(good, "combo", "left_semi").select(*combos.columns).unionByName(single)


def affinity(query: Iterable[str], table: DataFrame, terms: DataFrame) -> DataFrame:
    """(term, v): mean correlation of each term with the query's terms; a term with itself counts 1, undefined as null."""
    spark = table.sparkSession
    asked = spark.createDataFrame([(q,) for q in dict.fromkeys(query)], "y string")
    pairs = terms.select(F.col("term").alias("x")).distinct().join(asked, F.lit(True))  # k terms, a few words
    found = pairs.join(mirrored(table), ["x", "y"], "left").select("x", F.when(F.col("x") == F.col("y"), 1.0).otherwise(F.col("rho")).alias("rho"))
    return found.groupBy(F.col("x").alias("term")).agg(F.avg("rho").alias("v"))


def query_affinity(combos: DataFrame, query: Iterable[str], table: DataFrame) -> DataFrame:
    """(combo, level, avg_rho): mean correlation of a set with the query = mean of its terms' own means."""
    terms = combos.select(F.explode("combo").alias("term")).distinct()
    each = combos.select("combo", F.explode("combo").alias("term")).join(affinity(query, table, terms), "term")
    return each.groupBy("combo").agg(F.round(F.avg("v"), 6).alias("avg_rho")).select("combo", F.size("combo").alias("level"), "avg_rho")
