"""Many one-word or several-word queries in one job: the query is one more key of every step."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..operators import corpus, correlation, cube, lattice, matching, select
from ..schemas import settle

TECHNIQUES = ("single", "distance", "correlation")


class Batch:
    """queries: name -> terms. Each step reads the collection once for all queries."""

    def __init__(self, docs: DataFrame, queries: dict[str, list[str]], d: int = 50, k: int = 8, min_len: int = 4, delta: int = 5, level: int = 2, top: int = 10):
        self.docs, self.queries, self.d, self.k, self.min_len, self.delta, self.level, self.top = docs, queries, d, k, min_len, delta, level, top
        spark = docs.sparkSession
        self.asked = spark.createDataFrame([(q, t) for q, terms in queries.items() for t in dict.fromkeys(terms)], "query string, term string")
        self.n_docs = docs.count()
        words = sorted({t for terms in queries.values() for t in terms})
        hits = corpus.term_freq(docs, only=words).join(self.asked, "term").groupBy("query", "doc_id").agg(F.sum("f").cast("double").alias("score"))
        order = Window.partitionBy("query").orderBy(F.col("score").desc(), F.col("doc_id").asc())
        self.ranked = settle(hits.withColumn("rank", F.row_number().over(order)).filter(F.col("rank") <= d), "batch-ranked")
        best = docs.join(self.ranked.select("doc_id").distinct(), "doc_id", "left_semi")
        self.best = best.select("doc_id", "text")
        self.tf_hat = settle(corpus.term_freq(self.best), "batch-tf")
        own = self.tf_hat.join(self.ranked.select("query", "doc_id"), "doc_id").join(self.asked, ["query", "term"], "left_anti")
        self.keywords = settle(select.top_keywords_by(own, "query", k, min_len=min_len).select("query", "term"), "batch-keywords")
        terms = sorted({r["term"] for r in self.keywords.select("term").distinct().collect()} | set(words))  # queries * (k + 1) at most
        self.rho = settle(correlation.table_for(corpus.term_freq(docs, only=terms), self.n_docs, None), "batch-rho")

    def cells(self, technique: str) -> DataFrame:
        """(query, combo, score), correlated sets only."""
        if technique == "single":
            vtab = self.tf_hat.join(self.ranked.select("query", "doc_id"), "doc_id").join(self.keywords, ["query", "term"], "left_semi").withColumnRenamed("f", "v")
            found = cube.level(vtab, self.level, corr_rule="all_pairs", rho=self.rho, by=["query"])
        elif technique == "distance":
            rows = corpus.build_postings(self.best).join(self.ranked.select("query", "doc_id"), "doc_id")
            found = matching.distance(rows, self.keywords, self.level, self.delta, by=["query"], corr_rule="all_pairs", rho=self.rho)
        elif technique == "correlation":
            terms = self.keywords.unionByName(self.asked).distinct()
            sets = terms.groupBy("query").agg(F.sort_array(F.collect_set("term")).alias("t")).select("query", F.explode(lattice.combos(F.col("t"), self.level)).alias("combo"))
            valid = correlation.valid_sets(sets, self.rho, "all_pairs")
            pairs = terms.join(self.asked.withColumnRenamed("term", "y"), "query").withColumnRenamed("term", "x")
            v = pairs.join(correlation.mirrored(self.rho), ["x", "y"], "left").select("query", F.col("x").alias("term"), F.when(F.col("x") == F.col("y"), 1.0).otherwise(F.col("rho")).alias("rho")).groupBy("query", "term").agg(F.avg("rho").alias("v"))
            each = valid.select("query", "combo", F.explode("combo").alias("term")).join(v, ["query", "term"])
            found = each.groupBy("query", "combo").agg(F.round(F.avg("v"), 6).alias("score")).filter("score is not null")
        else:
            raise ValueError(f"unknown technique {technique}")
        return found.select("query", "combo", "score")

    def lists(self, techniques=TECHNIQUES) -> DataFrame:
        """(query, technique, rank, combo, combination, score)."""
        out = None
        for name in techniques:
            part = matching.listed(self.cells(name), self.top, by=["query"]).withColumn("technique", F.lit(name)).select("query", "technique", "rank", "combo", "combination", "score")
            out = part if out is None else out.unionByName(part)
        return out
