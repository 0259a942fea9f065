"""From a naive query to suggested queries: one lazy plan of the operators, with every choice in one place."""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators import apriori, corpus, correlation, cube, lattice, matching, select
from ..schemas import settle


@dataclass(frozen=True)
class Options:
    """d documents, k keywords, combinations of the given levels; the rest are readings the method leaves open."""

    technique: str = "single"
    engine: str = "array"
    d: int = 50
    k: int = 8
    levels: tuple[int, ...] = (2,)
    top: int | None = 10
    scorer: str = "tf_sum"
    match: str = "any"
    importance: str = "total_f"
    min_len: int = 4
    stop_terms: tuple[str, ...] = ()
    include_query: bool | None = None  # None: only for the correlation technique
    measure: str = "min_sum"
    min_freq: int = 1
    min_score: float = 0.0
    min_docs: int = 1  # support of Apriori for distance and correlation
    delta: int = 5
    unit: str = "tuples"
    span: str = "range"
    corr_rule: str = "all_pairs"
    min_rho: float = 0.0
    min_avg_rho: float | None = None
    cells_from: str = "lattice"  # or "docs": only sets that the best documents hold
    filter_at: str = "enumerate"
    direction: str = "bottom_up"
    prune: bool = False  # single, bottom_up: keep a set only if its prefix of the level below was kept
    extra: dict = field(default_factory=dict)


def _check(o: Options) -> None:
    """Options that the technique or the engine can't follow raise, so that nobody gets another engine than the one asked for."""
    def need(ok: bool, what: str) -> None:
        if not ok:
            raise ValueError(what)

    need(o.technique in ("single", "distance", "correlation"), f"unknown technique {o.technique}")
    need(o.engine in (*cube.ENGINES, "apriori"), f"unknown engine {o.engine}")
    need(o.direction in ("bottom_up", "top_down"), f"unknown direction {o.direction}")
    if o.engine == "apriori":
        need(o.corr_rule in ("none", "all_pairs") and (o.technique != "correlation" or o.corr_rule == "all_pairs"), "Apriori prunes by all_pairs only")
        need(o.technique != "distance" or (o.unit in ("tuples", "docs") and o.span == "range"), "Apriori counts tuples or documents with span range")
        need(o.technique != "correlation" or o.cells_from == "docs", "Apriori finds its sets in documents: cells_from must be docs")
    elif o.technique == "distance":
        need(o.engine == "array", f"the distance technique has no engine {o.engine}")
    elif o.technique == "correlation":
        need(o.engine in (("array",) if o.cells_from == "lattice" else ("array", "join", "mask")), f"the correlation technique has no engine {o.engine} for cells from {o.cells_from}")
    need(o.min_docs == 1 or (o.engine == "apriori" and o.technique != "single"), "min_docs is the support of Apriori for distance and correlation")
    need(not o.prune or (o.technique == "single" and o.engine != "apriori" and o.direction == "bottom_up"), "prune goes with the cube, bottom_up")


class Session:
    """What one query's steps share: the best documents, their keywords, the correlations.

    Texts are read for the query's terms, then for the best documents only, then for the keywords' totals; nothing is computed
    before it is needed, and small results that several steps read are written once."""

    def __init__(self, docs: DataFrame, query: Iterable[str] | None, options: Options | None = None, n_docs: int | None = None, **changes):
        self.docs, self.query = docs, None if query is None else list(query)
        self.o = replace(options or Options(), **changes)
        self._n = n_docs
        self._kept: dict[str, DataFrame] = {}

    def _once(self, name: str, build) -> DataFrame:
        if name not in self._kept:
            self._kept[name] = settle(build(), name)
        return self._kept[name]

    @property
    def n_docs(self) -> int:
        if self._n is None:
            self._n = self.docs.count()
        return self._n

    @property
    def spark(self):
        return self.docs.sparkSession

    def frequencies(self, terms: list[str] | None) -> DataFrame:
        """Frequencies of these terms in the whole collection; None: of all terms."""
        return corpus.term_freq(self.docs, only=terms)

    def ranked(self) -> DataFrame:
        def build():
            whole = self.query is None or self.o.scorer == "bm25"
            tf = self.frequencies(None if whole else self.query)
            return select.rank_documents(tf, self.query, self.o.d, self.o.scorer, self.o.match, self.n_docs if self.o.scorer in ("tf_idf", "bm25") else None)

        return self._once("ranked", build)

    def best_docs(self) -> DataFrame:
        return self.docs.join(self.ranked().select("doc_id"), "doc_id", "left_semi").select("doc_id", "text")

    def tf_hat(self) -> DataFrame:
        return self._once("tf_hat", lambda: corpus.term_freq(self.best_docs()))

    def post_hat(self) -> DataFrame:
        return corpus.build_postings(self.best_docs())

    def includes_query(self) -> bool:
        return self.o.technique == "correlation" if self.o.include_query is None else self.o.include_query

    def keywords(self) -> DataFrame:
        """The k keywords without the query's terms, which join them where the technique wants them."""
        def build():
            collection = self.frequencies(None) if self.o.importance == "tf_idf" else None
            best = select.top_keywords(self.tf_hat(), self.o.k, self.o.importance, self.query, self.o.min_len, self.o.stop_terms, collection, self.n_docs if collection is not None else None).select("term")
            if not self.includes_query() or self.query is None:
                return best
            return best.unionByName(self.spark.createDataFrame([(q,) for q in dict.fromkeys(self.query)], "term string")).distinct()

        return self._once("keywords", build)

    def terms(self) -> list[str]:
        """Keywords and query terms: at most k and a few, as literals that reach the scan."""
        return sorted({r["term"] for r in self.keywords().collect()} | set(self.query or ()))

    def rho(self) -> DataFrame:
        """Correlations over the whole collection, of these terms only."""
        return self._once("rho", lambda: correlation.table_for(self.frequencies(self.terms()), self.n_docs, None))

    def cells(self) -> DataFrame:
        """Cells of all levels. The cube goes through the lattice in the direction asked for, the others level by level."""
        o, out = self.o, None
        _check(o)
        for n in o.levels:
            lattice.guard(o.k + len(self.query or ()), n, o.d)
        if o.technique == "single" and o.engine != "apriori":
            vtab = matching.keyword_table("single", self.tf_hat(), self.keywords())
            found = cube.lattice_levels(vtab, o.levels, o.direction, o.min_score, o.prune, measure=o.measure, min_freq=o.min_freq, corr_rule=o.corr_rule, rho=self._rho_if_asked(), min_rho=o.min_rho, engine=o.engine, filter_at=o.filter_at)
            return found.select("combo", "level", "score")
        if o.engine == "apriori":
            return self._apriori()
        for n in sorted(o.levels, reverse=o.direction == "top_down"):
            part = self._cells_of(n)
            out = part if out is None else out.unionByName(part)
        return out

    def _rho_if_asked(self) -> DataFrame | None:
        return self.rho() if self.o.corr_rule != "none" or self.o.technique == "correlation" else None

    def _cells_of(self, n: int) -> DataFrame:
        o, rho = self.o, self._rho_if_asked()
        if o.technique == "distance":
            found = matching.distance(self.post_hat(), self.keywords(), n, o.delta, o.unit, o.span, o.min_score, o.corr_rule, rho, o.min_rho)
            return found.select("combo", "level", "score")
        if o.cells_from == "lattice":
            sets = lattice.cells(self.keywords(), [n])
        else:
            sets = cube.level(matching.keyword_table("single", self.tf_hat(), self.keywords()), n, engine=o.engine).select("combo", "level")
        return matching.correlation(sets, self.query or [], rho, o.min_avg_rho, o.corr_rule, o.min_rho)

    def _apriori(self) -> DataFrame:
        """All levels of one level-wise run; min_score is its support for single, min_docs for the other techniques."""
        o, rho, most = self.o, self._rho_if_asked(), max(self.o.levels)
        if o.technique == "single":
            vtab = matching.keyword_table("single", self.tf_hat(), self.keywords()).filter(F.col("v") >= o.min_freq)
            sets = apriori.frequent_sets(vtab, max(1, o.min_score), most, o.measure, o.corr_rule, rho, o.min_rho).withColumn("score", F.col("support"))
        elif o.technique == "distance":
            places = matching.keyword_table("distance", self.post_hat(), self.keywords())
            sets = apriori.near_sets(places, o.delta, o.min_docs, most, o.corr_rule, rho, o.min_rho)
            sets = sets.withColumn("score", F.col("score" if o.unit == "tuples" else "support")).filter(F.col("score") >= o.min_score)
        else:
            vtab = matching.keyword_table("single", self.tf_hat(), self.keywords())
            sets = apriori.correlated_sets(vtab, self.query or [], rho, o.min_docs, most, o.min_avg_rho, o.min_rho)
        return sets.filter(F.col("level").isin(list(o.levels))).select(F.col("items").alias("combo"), "level", "score")

    def list(self) -> DataFrame:
        return matching.listed(self.cells(), self.o.top)


class IndexedSession(Session):
    """The same on an index (sources.write_index): terms and documents are literals that prune partitions and reach the scan, so
    that a query reads the buckets of a few terms and of the d best documents instead of the collection."""

    def __init__(self, index, query: Iterable[str], options: Options | None = None, **changes):
        self.index, self.query, self.docs = index, list(query), None
        self.o = replace(options or Options(), **changes)
        if self.o.scorer == "bm25" or self.o.importance == "tf_idf":
            raise ValueError("bm25 and tf_idf keywords read the whole collection; use Session")
        self._n, self._kept = index.n_docs, {}

    @property
    def spark(self):
        return self.index.spark

    def frequencies(self, terms: list[str] | None) -> DataFrame:
        return self.index.of_terms(terms)

    def _ids(self) -> list[int]:
        return [r["doc_id"] for r in self.ranked().select("doc_id").collect()]  # d rows

    def tf_hat(self) -> DataFrame:
        return self._once("tf_hat", lambda: self.index.of_docs(self._ids()))

    def post_hat(self) -> DataFrame:
        return self.index.of_docs(self._ids(), positions=True)


def recommend(docs: DataFrame, query: Iterable[str] | None, options: Options | None = None, **changes) -> DataFrame:
    """(rank, combo, combination, score): the suggested queries."""
    return Session(docs, query, options, **changes).list()
