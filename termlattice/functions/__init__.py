"""Functions for users who write their own steps: Python, pandas and table functions beside the native forms they must equal,
and SQL names for the methods. Nothing on a default path uses them."""

from __future__ import annotations

import re
from collections.abc import Iterator
from itertools import combinations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..operators import corpus, correlation


@F.udf(T.StringType())
def normalize_term(text):
    """First run of letters, in lower case; null without one. Native: regexp_extract(lower(x), ...)."""
    found = re.search(r"[^\W\d_]+", text.lower()) if text is not None else None
    return found.group(0) if found else None


def combos_udf(level: int):
    """Native: lattice.combos."""

    @F.pandas_udf(T.ArrayType(T.ArrayType(T.StringType())))
    def run(terms: pd.Series) -> pd.Series:
        return terms.map(lambda t: [list(c) for c in combinations(t, level)])

    return run


@F.pandas_udf(T.DoubleType())
def pair_corr(x: pd.Series, y: pd.Series) -> float:
    """Native: corr."""
    return float(x.corr(y)) if len(x) > 1 and x.std() > 0 and y.std() > 0 else None


def windows_per_document(vtab: DataFrame, delta: int) -> DataFrame:
    """(combination, score): minimal windows of two terms, one document at a time; native: matching.distance(unit="windows")."""

    def run(rows: pd.DataFrame) -> pd.DataFrame:
        places = {k: sorted(v) for k, v in rows.groupby("term")["v"]}
        out = []
        for a, b in combinations(sorted(places), 2):
            events = sorted([(x, 0) for x in places[a]] + [(x, 1) for x in places[b]])
            last, n = [None, None], 0
            for x, i in events:
                last[i] = x
                if all(v is not None and v >= x - delta for v in last):
                    last, n = [None, None], n + 1
            if n:
                out.append((f"{a}, {b}", n))
        return pd.DataFrame(out, columns=["combination", "n"])

    return vtab.groupBy("doc_id").applyInPandas(run, "combination string, n long").groupBy("combination").agg(F.sum("n").cast("double").alias("score"))


def partition_cells(vtab: DataFrame, level: int) -> DataFrame:
    """(combination, score): a cell table in each partition, then one sum; native: cube.level. Documents must not be split."""

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        cells: dict[tuple, int] = {}
        for frame in frames:
            for terms, lows in zip(frame["terms"], frame["freqs"], strict=True):
                rows = sorted(zip(terms, lows, strict=True))
                for c in combinations(rows, level):
                    key = tuple(x[0] for x in c)
                    cells[key] = cells.get(key, 0) + min(x[1] for x in c)
        yield pd.DataFrame([(", ".join(k), v) for k, v in cells.items()], columns=["combination", "n"])

    docs = vtab.groupBy("doc_id").agg(F.collect_list("term").alias("terms"), F.collect_list("v").alias("freqs"))
    return docs.select("terms", "freqs").mapInPandas(run, "combination string, n long").groupBy("combination").agg(F.sum("n").cast("double").alias("score"))


def overlap_cogrouped(a: DataFrame, b: DataFrame) -> DataFrame:
    """(query, shared): combinations in both lists; native: measures.overlap."""

    def run(x: pd.DataFrame, y: pd.DataFrame) -> pd.DataFrame:
        query = (x if len(x) else y)["query"].iloc[0]
        return pd.DataFrame([(query, len(set(x["combination"]) & set(y["combination"])))], columns=["query", "shared"])

    return a.groupBy("query").cogroup(b.groupBy("query")).applyInPandas(run, "query string, shared long")


@F.udtf(returnType=T.StructType([T.StructField("combination", T.StringType()), T.StructField("level", T.IntegerType())]))
class LatticeCells:
    """All cells over the letters of a string."""

    def eval(self, letters: str):
        for n in range(1, len(letters) + 1):
            for c in combinations(sorted(letters), n):
                yield ", ".join(c), n


@F.udtf(returnType=T.StructType([T.StructField("combination", T.StringType()), T.StructField("low", T.LongType())]))
class DocCombos:
    """Sets of one document with their smallest frequency."""

    def eval(self, terms: list[str], freqs: list[int], level: int):
        for c in combinations(sorted(zip(terms, freqs, strict=True)), level):
            yield ", ".join(x[0] for x in c), min(x[1] for x in c)


def register(spark: SparkSession, docs: DataFrame | None = None, terms: list[str] | None = None) -> None:
    """SQL names: normalize_term, lattice_cells, doc_combos, rho(...); with docs also the views postings, term_freq and rho."""
    spark.udf.register("normalize_term", normalize_term)
    spark.udtf.register("lattice_cells", LatticeCells)
    spark.udtf.register("doc_combos", DocCombos)
    spark.sql("""create or replace temporary function rho(n double, qab double, la double, lb double, qaa double, qbb double) returns double
      return try_divide(n * qab - la * lb, sqrt(n * qaa - la * la) * sqrt(n * qbb - lb * lb))""")
    if docs is not None:
        corpus.build_postings(docs).createOrReplaceTempView("postings")
        corpus.term_freq(docs).createOrReplaceTempView("term_freq")
        if terms:
            correlation.table_for(corpus.term_freq(docs, only=terms), docs.count(), None).createOrReplaceTempView("rho")
