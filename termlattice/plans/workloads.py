"""The experiment workloads on the given tables. Timed ones return times; their cells are those of the engines."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import sources
from ..operators import apriori, corpus, cube, lattice, matching, measures, sampling, select
from ..schemas import settle
from .batch import Batch

#: Ten one-word queries that occur at every scale, and the flagship one.
TEN = ("that", "tion", "der", "thanedble", "nicht", "pour", "thintion", "erlytion", "ciónción", "worthless")
FLAGSHIP = "thintion"
TIMED = ("turns", "documents", "baskets", "long_docs")
SWEEP = (625, 1250, 2500, 5000, 10000)


def ten_queries(spark: SparkSession, sf_dir: str, **params) -> Batch:
    return Batch(sources.load(spark, sf_dir, "documents"), {q: [q] for q in TEN}, **params)


def w1(spark, sf_dir, collections=sources.COLLECTIONS) -> DataFrame:
    """Profile of every collection."""
    out = None
    for name in collections:
        part = corpus.profile(sources.collection(spark, sf_dir, name), name)
        out = part if out is None else out.unionByName(part)
    return out


def w2(spark, sf_dir, **params) -> DataFrame:
    """Ten queries, three techniques."""
    return ten_queries(spark, sf_dir, **params).lists()


def w3(spark, sf_dir, query: str = FLAGSHIP, top: int = 3) -> DataFrame:
    """The first suggestions of each technique side by side."""
    lists = Batch(sources.load(spark, sf_dir, "documents"), {query: [query]}, top=top).lists()
    part = lambda t: lists.filter(F.col("technique") == t).select("rank", F.col("combination").alias(t), F.col("score").alias(f"{t}_score"))
    return part("single").join(part("distance"), "rank", "full").join(part("correlation"), "rank", "full")


def w4(spark, sf_dir, n: int = 10) -> DataFrame:
    """Overlap of the frequency and distance lists, for each query and on average."""
    lists = ten_queries(spark, sf_dir).lists(("single", "distance"))
    each = settle(measures.overlap(lists.filter("technique = 'single'"), lists.filter("technique = 'distance'"), n), "overlap")
    mean = each.agg(F.lit("(mean)").alias("query"), F.sum("shared").alias("shared"), F.round(F.avg("share"), 6).alias("share"), F.round(F.avg("jaccard"), 6).alias("jaccard"))
    return each.unionByName(mean)


def w5(spark, sf_dir) -> DataFrame:
    """Lists judged by the labels of the documents behind them; see measures.label_judgements."""
    batch = ten_queries(spark, sf_dir)
    lists = settle(batch.lists(), "lists")
    judged = measures.label_judgements(lists, batch.tf_hat, batch.ranked, sources.load(spark, sf_dir, "labels"))
    return measures.majority_accuracy(lists, judged)


class Whole:
    """A collection without a query: its first d documents by words, their k keywords, and the rows of both."""

    def __init__(self, spark: SparkSession, sf_dir: str, collection: str, d: int = 10000, k: int = 5):
        self.tf = settle(sources.collection(spark, sf_dir, collection), "whole-tf")
        self.k, self.d, self.collection = k, d, collection

    def restricted(self, d: int | None = None) -> DataFrame:
        """Extraction of the rows of the chosen documents and keywords: (doc_id, term, v)."""
        ranked = settle(select.rank_documents(self.tf, None, d or self.d), "whole-ranked")
        hat = corpus.restrict(self.tf, ranked)
        kw = settle(select.top_keywords(hat, self.k), "whole-keywords")
        return matching.keyword_table("single", hat, kw)

    def ranked(self) -> DataFrame:
        return select.rank_documents(self.tf, None, self.d)


def _engine(name: str, vtab: DataFrame, level: int) -> DataFrame:
    if name == "apriori":
        return apriori.frequent_sets(vtab, 1, level).filter(F.col("level") == level)
    return cube.level(vtab, level, "doc_count", engine={"cube": "array"}.get(name, name))


RUNS = "engine string, collection string, d long, level int, seconds double, rows long, passes int"


def timed_engines(spark, sf_dir, engines=("cube", "apriori"), collections=TIMED, sizes=(10000,), levels=(2, 3), k: int = 5, repeats: int = 1, warm: int = 0) -> DataFrame:
    """(engine, collection, d, level, seconds, rows, passes): extraction and computation together, from settled frequencies.
    Medians of repeats after warm runs; d is what the collection has, where it has fewer documents than asked for."""
    rows = []
    for collection in collections:
        whole = Whole(spark, sf_dir, collection, max(sizes), k)
        there = whole.tf.select("doc_id").distinct().count()
        for d in dict.fromkeys(min(x, there) for x in sizes):
            for level in levels:
                for engine in engines:
                    _, _, seconds, n = measures.timed(engine, lambda e=engine, d=d, n=level, w=whole: _engine(e, w.restricted(d), n), repeats=repeats, warm=warm)
                    rows.append((engine, collection, d, level, seconds, n, measures.passes(engine, level)))
    return spark.createDataFrame(rows, RUNS)


def w6(spark, sf_dir, **p) -> DataFrame:
    """Cube, levels 2 and 3, every collection."""
    return timed_engines(spark, sf_dir, ("cube",), **p)


def w7(spark, sf_dir, **p) -> DataFrame:
    """Apriori, the same."""
    return timed_engines(spark, sf_dir, ("apriori",), **p)


def w8(spark, sf_dir, sizes=SWEEP, **p) -> DataFrame:
    """Cube, growing numbers of documents."""
    return timed_engines(spark, sf_dir, ("cube",), ("documents",), sizes, **p)


def w9(spark, sf_dir, sizes=SWEEP, **p) -> DataFrame:
    """Apriori, the same."""
    return timed_engines(spark, sf_dir, ("apriori",), ("documents",), sizes, **p)


#: The stand-ins of the three timed collections that samples are drawn from.
SAMPLED = ("turns", "documents", "baskets")


def sampled_engines(spark, sf_dir, engine: str, collections=SAMPLED, tau: int = 10, size: int = 1000, levels=(2, 3), k: int = 5, repeats: int = 1, warm: int = 0) -> DataFrame:
    """The same for tau samples of the first d documents, all in one job."""
    rows = []
    for collection in collections:
        whole = Whole(spark, sf_dir, collection, k=k)
        ranked = settle(whole.ranked(), "sampled-ranked")
        there = ranked.count()
        for level in levels:
            def run(n=level, w=whole, r=ranked):
                drawn = settle(sampling.weights(sampling.draw(r, tau, size)), "sampled-draws")
                per = sampling.run(drawn, w.tf, k, n, measure="doc_count", engine={"cube": "array"}.get(engine, engine))
                return sampling.combine(per, "all", tau)

            _, _, seconds, n = measures.timed(engine, run, repeats=repeats, warm=warm)
            rows.append((engine, collection, there, level, seconds, n, measures.passes(engine, level)))
    return spark.createDataFrame(rows, RUNS)


def w10(spark, sf_dir, **p) -> DataFrame:
    """Cube on ten samples, in one job, every timed collection."""
    return sampled_engines(spark, sf_dir, "cube", **p)


def w11(spark, sf_dir, **p) -> DataFrame:
    """Apriori on ten samples, in one job, every timed collection."""
    return sampled_engines(spark, sf_dir, "apriori", **p)


def accuracy(spark, sf_dir, engine: str, collections=SAMPLED, tau: int = 10, size: int = 1000, d: int = 10000, k: int = 8, levels=(2, 3)) -> DataFrame:
    """(collection, level, i, found, total, pct): how much of the full run's sets the first i samples show."""
    out = None
    for collection in collections:
        whole = Whole(spark, sf_dir, collection, d, k)
        ranked = settle(whole.ranked(), "accuracy-ranked")
        drawn = settle(sampling.weights(sampling.draw(ranked, tau, size)), "accuracy-draws")
        vtab, samples = settle(whole.restricted(), "accuracy-rows"), settle(sampling.restricted(drawn, whole.tf, k), "accuracy-samples")
        if engine == "apriori":  # one level-wise run gives all levels
            every = settle(apriori.frequent_sets(vtab, 1, max(levels)), "accuracy-full")
            each = settle(apriori.frequent_sets(samples, 1, max(levels), by=("sample_id",), weight="weight"), "accuracy-sets")
        for level in levels:
            if engine == "apriori":
                full, per = (x.filter(F.col("level") == level).withColumnRenamed("items", "combo") for x in (every, each))
            else:
                full = cube.level(vtab, level, "doc_count", engine="array")
                per = cube.level(samples, level, "doc_count", by=["sample_id"], weight="weight")
            found = measures.sampling_accuracy(settle(full.select("combo"), "accuracy-full"), per.select("sample_id", "combo"), tau)
            found = found.select(F.lit(collection).alias("collection"), F.lit(level).alias("level"), "i", "found", "total", "pct")
            out = found if out is None else out.unionByName(found)
    return out


def w12(spark, sf_dir, **p) -> DataFrame:
    """Accuracy over samples, cube, every timed collection."""
    return accuracy(spark, sf_dir, "cube", **p)


def w13(spark, sf_dir, **p) -> DataFrame:
    """Accuracy over samples, Apriori, every timed collection."""
    return accuracy(spark, sf_dir, "apriori", **p)


def scale_up(spark, sf_dir, tau: int = 10, size: int = 100, d: int = 1000, k: int = 8, level: int = 2) -> DataFrame:
    """(combo, estimate, score): mean counts over the samples times d / size, beside the counts of all d documents."""
    whole = Whole(spark, sf_dir, "documents", d, k)
    ranked = settle(whole.ranked(), "scaled-ranked")
    vtab = settle(whole.restricted(), "scaled-rows")
    drawn = settle(sampling.weights(sampling.draw(ranked, tau, size)), "scaled-draws")
    per = sampling.run(drawn, whole.tf, k, level, measure="doc_count")
    found = sampling.combine(per, "all", tau, ranked.count() / size).select("combo", F.col("score").alias("estimate"))
    return found.join(cube.level(vtab, level, "doc_count").select("combo", "score"), "combo", "full").select("combo", "estimate", "score")


def w14(spark, sf_dir, collection: str = "documents", d: int = 10000, k: int = 5) -> DataFrame:
    """Extraction of the restricted frequencies apart from the engines."""
    whole = Whole(spark, sf_dir, collection, d, k)
    rows = measures.phases("cube", whole.restricted, lambda v: _engine("cube", v, 2)) + measures.phases("apriori", whole.restricted, lambda v: _engine("apriori", v, 2))
    return measures.times_frame(spark, rows)


def w15(spark, sf_dir) -> DataFrame:
    """(technique, seconds, accurate): time of each technique over the ten queries, and the share of accurate lists."""
    batch = ten_queries(spark, sf_dir)
    rows = [measures.timed(t, lambda t=t: batch.cells(t)) for t in ("single", "distance", "correlation")]
    share = w5(spark, sf_dir).groupBy(F.col("technique").alias("label")).agg(F.round(F.avg(F.col("accurate").cast("double")), 6).alias("accurate"))
    return measures.times_frame(spark, rows).join(share, "label").select(F.col("label").alias("technique"), "seconds", "accurate")


def w16(spark, sf_dir, **p) -> DataFrame:
    """(engine, cv): how steady each engine's time is across collections."""
    return measures.stability(timed_engines(spark, sf_dir, levels=(2,), **p))


def cells_of_lattice(terms: DataFrame) -> DataFrame:
    """All cells over the distinct values of the column term, a few of them: 2 ** k - 1 rows."""
    kw = settle(terms.filter("term is not null").distinct(), "lattice-terms")
    return lattice.cells(kw, list(range(1, max(1, kw.count()) + 1)))
