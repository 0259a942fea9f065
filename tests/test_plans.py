"""Physical plans: what is read, pushed down, broadcast, and what never appears."""

import pytest
from pyspark.sql import functions as F

from termlattice.operators import corpus, correlation, cube, matching, measures, select
from termlattice.plans.batch import Batch
from termlattice.plans.recommend import IndexedSession, Options, Session, recommend
from termlattice.sources import Index, load, write_index

SF = "/root/testdata/sf0.001"


def plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


@pytest.fixture(scope="module")
def docs(spark):
    return load(spark, SF, "documents")


def test_ranking_reads_two_columns_and_takes_in_order(docs):
    p = plan(select.rank_documents(corpus.term_freq(docs, only=["thintion"]), ["thintion"], 50))
    assert "ReadSchema: struct<doc_id:bigint,text:string>" in p and "TakeOrderedAndProject" in p
    assert p.count("FileScan") == 1 and "Contains(lower(text" in p.replace("contains", "Contains")


@pytest.mark.parametrize("technique", ["single", "distance", "correlation"])
def test_no_python_on_the_default_path(docs, technique):
    p = plan(recommend(docs, ["thintion"], technique=technique))
    assert "Python" not in p and "Pandas" not in p and "Arrow" not in p
    assert "CartesianProduct" not in p


def test_cube_is_one_pass(docs):
    x = Session(docs, ["thintion"])
    v = matching.keyword_table("single", x.tf_hat(), x.keywords())
    x.ranked()
    df = cube.level(v, 2, corr_rule="all_pairs", rho=x.rho())
    p = plan(df)
    restricted = [line for line in p.splitlines() if "FileScan" in line and "tf_hat" in line]
    assert len(restricted) == 1 and "BroadcastHashJoin" in p
    assert measures.passes("cube", 3) == 1 and measures.passes("apriori", 3) == 3


def test_one_scan_for_both_sums(docs):
    assert plan(correlation.one_pass(corpus.term_freq(docs, only=["that", "with"]))).count("FileScan") == 1


def test_in_place_frequencies_do_not_shuffle(docs):
    assert "Exchange" not in plan(corpus.term_freq_in_place(docs)) and "Exchange" not in plan(corpus.build_postings(docs))


def test_index_prunes_and_pushes_down(spark, docs, tmp_path):
    write_index(docs.select("doc_id", "text"), str(tmp_path / "index"), buckets=8)
    index = Index(spark, str(tmp_path / "index"))
    assert index.n_docs == docs.count()
    rows = index.of_terms(["thintion", "that"])
    p = plan(rows)
    assert "PartitionFilters: [" in p and "term_bucket" in p.split("PartitionFilters:")[1][:200] and "In(term" in p
    want = corpus.term_freq(docs, only=["thintion", "that"])
    assert sorted(map(tuple, rows.collect())) == sorted(map(tuple, want.collect()))
    ids = [1, 5, 28]
    assert sorted(map(tuple, index.of_docs(ids).select("doc_id", "term", "f").collect())) == sorted(map(tuple, corpus.term_freq(docs.filter(F.col("doc_id").isin(ids))).collect()))
    assert index.of_docs(ids, positions=True).count() == corpus.build_postings(docs.filter(F.col("doc_id").isin(ids))).count()
    ranked = select.rank_documents(index.of_terms(["thintion"]), ["thintion"], 50)
    assert sorted(map(tuple, ranked.collect())) == sorted(map(tuple, Session(docs, ["thintion"]).ranked().collect()))


@pytest.mark.parametrize("technique", ["single", "distance", "correlation"])
def test_suggestions_from_the_index(spark, docs, tmp_path, technique):
    write_index(docs.select("doc_id", "text"), str(tmp_path / "index"), buckets=4)
    index = Index(spark, str(tmp_path / "index"))
    for query in (["thintion"], ["tion", "that"], ["ring"]):
        own = IndexedSession(index, query, technique=technique).list().collect()
        assert [tuple(r) for r in own] == [tuple(r) for r in recommend(docs, query, technique=technique).collect()]
    with pytest.raises(ValueError):
        IndexedSession(index, ["that"], scorer="bm25")


def test_batch_equals_single_queries(docs):
    batch = Batch(docs, {q: [q] for q in ("thintion", "tion")})
    lists = {(r["query"], r["technique"], r["rank"]): (r["combination"], r["score"]) for r in batch.lists().collect()}
    for q in ("thintion", "tion"):
        for technique in ("single", "distance", "correlation"):
            own = {r["rank"]: (r["combination"], r["score"]) for r in recommend(docs, [q], technique=technique).collect()}
            assert own == {k[2]: v for k, v in lists.items() if k[:2] == (q, technique)}


def test_engines_agree_on_the_facade(docs):
    lists = [recommend(docs, ["tion"], Options(engine=e, measure="doc_count")).select("combination", "score").collect() for e in ("array", "join", "mask", "grouping_sets", "apriori")]
    assert all(sorted(x) == sorted(lists[0]) for x in lists) and lists[0]


def test_edges(docs, spark):
    assert recommend(docs, ["ring"]).count() == 0
    assert recommend(docs, ["ring"], technique="correlation").count() == 0
    assert recommend(docs, ["thintion"], k=1).count() == 0
    assert recommend(docs, ["thintion"], technique="distance", delta=0).count() == 0
    assert recommend(docs, ["ciónción"]).count() > 0
    assert recommend(docs, ["thintion"], technique="correlation", cells_from="docs").count() > 0
    empty = spark.createDataFrame([(1, None), (2, "")], "doc_id long, text string")
    assert recommend(empty, ["a"]).count() == 0 and recommend(empty, None).count() == 0
    with pytest.raises(ValueError):
        recommend(docs, ["that"], technique="unknown")


def test_options_that_do_not_apply_raise(docs):
    wrong = [
        {"technique": "distance", "engine": "mask"}, {"technique": "distance", "engine": "apriori", "unit": "windows"}, {"technique": "distance", "engine": "apriori", "span": "gaps"},
        {"technique": "correlation", "engine": "apriori"}, {"technique": "correlation", "engine": "join"}, {"technique": "correlation", "cells_from": "docs", "engine": "grouping_sets"},
        {"engine": "apriori", "corr_rule": "any"}, {"engine": "none"}, {"direction": "sideways"}, {"min_docs": 2}, {"prune": True, "direction": "top_down"},
    ]
    for options in wrong:
        with pytest.raises(ValueError):
            recommend(docs, ["thintion"], **options)


def test_apriori_equals_the_cube_for_every_technique(docs):
    lists = lambda **o: [tuple(r) for r in recommend(docs, ["tion"], Options(levels=(2, 3), top=None, **o)).collect()]
    for options in ({"technique": "distance"}, {"technique": "distance", "unit": "docs"}, {"technique": "correlation", "cells_from": "docs"}):
        assert lists(**options) == lists(engine="apriori", **options) != []
    fewer = lists(technique="distance", unit="docs", engine="apriori", min_docs=3)
    assert fewer and [x for x in lists(technique="distance", unit="docs") if x[-1] >= 3] == fewer


def test_levels_in_both_directions(docs):
    lists = [sorted(map(str, recommend(docs, ["tion"], levels=(1, 2, 3), top=None, direction=w, engine=e).select("combination", "score").collect())) for w in ("bottom_up", "top_down") for e in ("array", "mask")]
    assert lists[0] and all(x == lists[0] for x in lists)


def test_ranks_of_a_whole_collection_by_ranges(spark, docs):
    tf = corpus.term_freq(docs)
    for scorer, query in (("tf_sum", None), ("tf_sum", ["that"]), ("coverage", ["that", "with"])):
        whole = select.rank_documents(tf, query, None, scorer)
        n = whole.count()
        assert sorted(map(tuple, whole.collect())) == sorted(map(tuple, select.rank_documents(tf, query, n, scorer).collect()))
    assert select.rank_documents(tf.limit(0), None, None).count() == 0


def test_mask_engine_counts_frequencies_not_units(spark):
    """A frequency of a million makes one row, and the sums of the other engines."""
    v = spark.createDataFrame([(1, "a", 10**6), (1, "b", 3), (1, "c", 10**6), (2, "a", 2), (2, "b", 5), (3, "c", 1), (3, "a", 1)], "doc_id long, term string, v long")
    for m in (1, 2, 3, 4):
        for n in (1, 2, 3):
            got = [sorted(map(str, cube.level(v, n, min_freq=m, engine=e).collect())) for e in ("mask", "array")]
            assert got[0] == got[1]


def test_correlation_table_needs_a_bound(docs):
    with pytest.raises(ValueError):
        correlation.table(corpus.term_freq(docs), 200, 1)


def test_batch_limits_ranks_before_the_shuffle(docs):
    """A common word's hits don't all reach one task: each task keeps its d best."""
    from pyspark.sql import Window

    hits = corpus.term_freq(docs, only=["that"]).select(F.pmod("doc_id", F.lit(3)).alias("query"), "doc_id", F.col("f").cast("double").alias("score"))
    order = Window.partitionBy("query").orderBy(F.col("score").desc(), F.col("doc_id").asc())
    p = plan(hits.withColumn("rank", F.row_number().over(order)).filter(F.col("rank") <= 50))
    assert p.count("WindowGroupLimit") >= 1
