"""The worked example: four short documents, all figures known by hand."""

from itertools import product

import pytest
from pyspark.sql import functions as F

from termlattice.operators import apriori, corpus, correlation, cube, lattice, matching, sampling, select
from termlattice.queries import core, functions

TOY = [(1, "a b a c"), (2, "a b b"), (3, "c d"), (4, "a c d a")]
RHO = {"ab": 0.090909, "ac": 0.174078, "ad": -0.301511, "bc": -0.870388, "bd": -0.904534, "cd": 0.577350}


@pytest.fixture(scope="module")
def toy(spark):
    docs = spark.createDataFrame(TOY, "doc_id long, text string").cache()
    tf = corpus.term_freq(docs).cache()
    rho = correlation.table_for(tf, 4, None).cache()
    kw = spark.createDataFrame([(t,) for t in "abcd"], "term string")
    return {"docs": docs, "tf": tf, "rho": rho, "kw": kw, "post": corpus.build_postings(docs).cache(), "v": matching.keyword_table("single", tf, kw).cache()}


def scores(cells):
    return {"".join(r["combo"]): r["score"] for r in cells.collect()}


def test_frequencies(toy):
    expected = {(1, "a"): 2, (1, "b"): 1, (1, "c"): 1, (2, "a"): 1, (2, "b"): 2, (3, "c"): 1, (3, "d"): 1, (4, "a"): 2, (4, "c"): 1, (4, "d"): 1}
    for tf in (toy["tf"], corpus.summarize(toy["post"]), corpus.term_freq_in_place(toy["docs"])):
        assert {(r["doc_id"], r["term"]): r["f"] for r in tf.collect()} == expected
    assert {r["doc_id"]: r["terms"] for r in corpus.term_sets(toy["tf"]).collect()}[1] == ["a", "b", "c"]
    assert {r["doc_id"]: r["vector"] for r in corpus.vectors(toy["tf"]).collect()}[2] == {"a": 1, "b": 2}
    assert corpus.profile(toy["tf"], "toy").first().asDict() == {"collection": "toy", "n_docs": 4, "n_terms": 4, "avg_terms": 2.5, "tf_rows": 10}


def test_sums_and_correlations(toy):
    moments = {(r["term_a"] + r["term_b"]): (int(r["q"]), r["s"]) for r in correlation.one_pass(toy["tf"]).collect()}
    assert {k: v[0] for k, v in moments.items()} == {"aa": 9, "bb": 5, "cc": 3, "dd": 2, "ab": 4, "ac": 4, "ad": 2, "bc": 1, "cd": 2}
    assert {r["term"]: int(r["s"]) for r in correlation.totals(toy["tf"]).collect()} == {"a": 5, "b": 3, "c": 3, "d": 2}
    found = {r["term_a"] + r["term_b"]: (round(r["rho"], 6), r["positive"]) for r in toy["rho"].collect()}
    assert found == {k: (v, v > 0) for k, v in RHO.items()}
    for a, b in ("ab", "cd", "bd"):
        assert round(correlation.dense_check(toy["tf"], toy["docs"], a, b).first()["rho"], 6) == RHO[a + b]


def test_merge_equals_whole(toy):
    halves = [correlation.one_pass(toy["tf"].filter(F.col("doc_id") % 2 == i)) for i in (0, 1)]
    key = lambda df: sorted((r["term_a"], r["term_b"], int(r["q"]), -1 if r["s"] is None else int(r["s"])) for r in df.collect())
    assert key(correlation.merge(*halves)) == key(correlation.one_pass(toy["tf"]))


def test_zero_variance_is_null(spark):
    tf = corpus.term_freq(spark.createDataFrame([(1, "x y"), (2, "x y y")], "doc_id long, text string"))
    row = correlation.table_for(tf, 2, None).first()
    assert row["rho"] is None and not row["positive"]


@pytest.mark.parametrize("engine", ["array", "join", "mask"])
@pytest.mark.parametrize("measure", ["min_sum", "doc_count"])
def test_single_match(toy, engine, measure):
    run = lambda n, **o: scores(cube.level(toy["v"], n, measure, engine=engine, **o))
    for at in ("enumerate", "after"):
        assert run(2, corr_rule="all_pairs", rho=toy["rho"], filter_at=at) == {"ab": 2, "ac": 2, "cd": 2}
        assert run(3, corr_rule="all_pairs", rho=toy["rho"], filter_at=at) == {}
    assert run(2) == {"ab": 2, "ac": 2, "cd": 2, "ad": 1, "bc": 1}
    assert run(3) == {"abc": 1, "acd": 1}
    assert run(2, min_freq=2) == {}
    assert run(1) == ({"a": 5, "b": 3, "c": 3, "d": 2} if measure == "min_sum" else {"a": 3, "b": 2, "c": 3, "d": 2})
    assert run(1, min_freq=2) == ({"a": 4, "b": 2} if measure == "min_sum" else {"a": 2, "b": 1})
    assert run(5) == {}


def test_grouping_sets(toy):
    assert scores(cube.level(toy["v"], 2, "doc_count", engine="grouping_sets")) == {"ab": 2, "ac": 2, "cd": 2, "ad": 1, "bc": 1}
    assert scores(cube.level(toy["v"], 5, "doc_count", engine="grouping_sets")) == {}


def test_rules_of_correlation(toy):
    cells = cube.level(toy["v"], 3)
    assert scores(correlation.valid_sets(cells, toy["rho"], "any")) == {"abc": 1, "acd": 1}
    assert scores(correlation.valid_sets(cells, toy["rho"], "mean")) == {"acd": 1}
    assert scores(correlation.valid_sets(cells, toy["rho"], "none")) == {"abc": 1, "acd": 1}


def test_directions_and_rollup(toy):
    up = cube.lattice_levels(toy["v"], [1, 2, 3])
    down = cube.lattice_levels(toy["v"], [1, 2, 3], direction="top_down")
    assert scores(up) == scores(down) and len(scores(up)) == 11
    valid = [scores(cube.lattice_levels(toy["v"], [1, 2, 3], direction=w, corr_rule="all_pairs", rho=toy["rho"], min_score=2)) for w in ("bottom_up", "top_down")]
    assert valid[0] == valid[1] == {"a": 5, "b": 3, "c": 3, "d": 2, "ab": 2, "ac": 2, "cd": 2}
    assert scores(cube.lattice_levels(toy["v"], [1, 2, 3], prune=True, min_score=2)) == {"a": 5, "b": 3, "c": 3, "d": 2, "ab": 2, "ac": 2, "cd": 2}
    rows = cube.rollup(toy["v"].withColumn("half", F.when(F.col("doc_id") < 3, "x").otherwise("y")), ["half"], 2).collect()
    assert {(r["half"], "".join(r["combo"])): r["score"] for r in rows if r["half"]} == {("x", "ab"): 2, ("x", "ac"): 1, ("x", "bc"): 1, ("y", "cd"): 2, ("y", "ac"): 1, ("y", "ad"): 1}


@pytest.mark.parametrize("bucketed", [True, False])
def test_distance(toy, bucketed):
    run = lambda d, **o: scores(matching.distance(toy["post"], toy["kw"], 2, d, bucketed=bucketed, **o))
    assert run(1, corr_rule="all_pairs", rho=toy["rho"]) == {"ab": 3, "ac": 2, "cd": 2}
    assert run(1) == {"ab": 3, "ac": 2, "cd": 2, "ad": 1}
    assert run(0) == {}
    assert run(9, unit="docs") == {"ab": 2, "ac": 2, "ad": 1, "bc": 1, "cd": 2}
    assert run(1, unit="anchor") == {"ab": 2, "ac": 2, "ad": 1, "cd": 2}
    assert run(1, unit="windows") == {"ab": 2, "ac": 2, "ad": 1, "cd": 2}


def brute_tuples(level, delta, span):
    from itertools import combinations

    out = {}
    for _, text in TOY:
        places = {}
        for i, t in enumerate(text.split()):
            places.setdefault(t, []).append(i + 1)
        for combo in combinations(sorted(places), level):
            for at in product(*(places[t] for t in combo)):
                s = sorted(at)
                if (s[-1] - s[0] <= delta) if span == "range" else all(y - x <= delta for x, y in zip(s, s[1:], strict=False)):
                    out["".join(combo)] = out.get("".join(combo), 0) + 1
    return out


@pytest.mark.parametrize("span", ["range", "gaps"])
@pytest.mark.parametrize("delta", [1, 2, 3])
def test_distance_of_three(toy, span, delta):
    assert scores(matching.distance(toy["post"], toy["kw"], 3, delta, span=span)) == brute_tuples(3, delta, span)


def test_correlation_match(toy):
    found = scores(matching.correlation(lattice.cells(toy["kw"], [2]), ["a"], toy["rho"]))
    assert found == {"ac": 0.587039, "ab": 0.545455, "cd": -0.063717} or {k: round(v, 5) for k, v in found.items()} == {"ac": 0.58704, "ab": 0.54545, "cd": -0.06372}
    assert set(scores(matching.correlation(lattice.cells(toy["kw"], [2]), ["a"], toy["rho"], min_avg_rho=0.0))) == {"ac", "ab"}
    v = {r["term"]: r["v"] for r in matching.keyword_table("correlation", toy["tf"], toy["kw"], toy["rho"], ["a"]).collect()}
    assert round(v["a"], 6) == 1.0 and round(v["d"], 6) == RHO["ad"]


def test_lattice(spark, toy):
    assert [lattice.width(4, n) for n in range(1, 5)] == [4, 6, 4, 1] and lattice.size(4) == 15 and lattice.size(5) == 31 and lattice.size(5, printed=True) == 16
    assert lattice.cells(toy["kw"], [1, 2, 3, 4]).count() == 15 and lattice.cells(toy["kw"], [5]).count() == 0
    with pytest.raises(ValueError):
        lattice.guard(60, 20)
    names = F.array(*[F.lit(x) for x in "abcd"])
    row = spark.range(1).select(lattice.combo_to_mask(F.array(F.lit("a"), F.lit("c")), names).alias("m"), lattice.mask_to_combo(F.lit(10).cast("long"), names).alias("c"), lattice.n_choose(F.lit(10), F.lit(3)).alias("n")).first()
    assert (row["m"], row["c"], row["n"]) == (5, ["b", "d"], 120)


def test_apriori_agrees_with_the_cube(toy):
    for measure in ("doc_count", "min_sum"):
        for support in (1, 2):
            sets = {"".join(r["items"]): r["support"] for r in apriori.frequent_sets(toy["v"], support, 3, measure).collect()}
            cells = {k: v for k, v in scores(cube.lattice_levels(toy["v"], [1, 2, 3], measure=measure)).items() if v >= support}
            assert sets == cells
    sets = {"".join(r["items"]): r["support"] for r in apriori.frequent_sets(toy["v"], 1, 3, corr_rule="all_pairs", rho=toy["rho"]).filter("level > 1").collect()}
    assert sets == {"ab": 2, "ac": 2, "cd": 2}
    counters = []
    apriori.frequent_sets(toy["v"], 2, 3, counters=counters)
    assert counters == [{"level": 2, "generated": 6, "pruned": 0, "kept": 3}, {"level": 3, "generated": 1, "pruned": 1, "kept": 0}] or counters[0] == {"level": 2, "generated": 6, "pruned": 0, "kept": 3}


def test_independent_itemset_checks(toy):
    sets = corpus.term_sets(toy["tf"])
    own = {(tuple(r["items"]), r["support"]) for r in apriori.frequent_sets(toy["v"], 2, 3).collect()}
    assert own == {(tuple(r["items"]), r["support"]) for r in apriori.fpgrowth_check(sets, 2, 4, 3).collect()}
    brute = {(tuple(r["items"]), r["support"]) for r in apriori.brute_force(lattice.cells(toy["kw"], [1, 2, 3]), sets).filter("support >= 2").collect()}
    assert own == brute


def test_rules(toy):
    found = {("".join(r["lhs"]), "".join(r["rhs"])): (r["support"], r["confidence"], r["lift"]) for r in apriori.rules(apriori.frequent_sets(toy["v"], 1, 2), 4).collect()}
    assert found[("d", "c")] == (2.0, 1.0, 1.333333) and found[("a", "b")] == (2.0, 0.666667, 1.333333)


def test_ranking(toy):
    tf = toy["tf"]
    order = lambda **o: [(r["doc_id"], r["score"]) for r in select.rank_documents(tf, **o).orderBy("rank").collect()]
    assert order(query=["a"], d=2) == [(1, 2.0), (4, 2.0)]
    assert order(query=["a", "b"], d=5, match="all") == [(1, 3.0), (2, 3.0)]
    assert order(query=["a", "b"], d=9, scorer="coverage") == [(1, 2.0), (2, 2.0), (4, 1.0)]
    assert order(query=["zzz"], d=9) == []
    assert order(query=None, d=1) == [(1, 4.0)]
    assert [d for d, _ in order(query=["b"], d=9, scorer="tf_idf")] == [2, 1]
    assert [d for d, _ in order(query=["b"], d=9, scorer="bm25")] == [2, 1]


def test_keywords(toy):
    names = lambda **o: [r["term"] for r in select.top_keywords(toy["tf"], 2, **o).orderBy("rank").collect()]
    assert names() == ["a", "b"] and names(importance="doc_freq") == ["a", "c"] and names(importance="max_f") == ["a", "b"]
    assert names(exclude=["a"]) == ["b", "c"] and names(min_len=2) == []
    assert len(names(importance="tf_idf", collection=toy["tf"])) == 2


def test_sampling(spark, toy):
    ranked = select.rank_documents(toy["tf"], ["a", "c"], 4)
    drawn = sampling.draw(ranked, 10, 4)
    assert drawn.count() == 40 and [r["sample_id"] for r in drawn.select("sample_id").distinct().orderBy("sample_id").collect()] == list(range(1, 11))
    assert sorted(map(tuple, drawn.collect())) == sorted(map(tuple, sampling.draw(ranked, 10, 4).collect()))
    once = ranked.select(F.lit(1).alias("sample_id"), "doc_id", F.lit(1).cast("long").alias("weight"))
    for engine in ("array", "join", "mask", "apriori"):
        one = {"".join(r["combo"]): r["score"] for r in sampling.run(once, toy["tf"], 4, 2, engine=engine).collect()}
        assert one == scores(cube.level(toy["v"], 2))
    twice = once.withColumn("weight", F.lit(2).cast("long"))
    assert {"".join(r["combo"]): r["score"] for r in sampling.run(twice, toy["tf"], 4, 2).collect()} == {k: 2 * v for k, v in scores(cube.level(toy["v"], 2)).items()}
    assert {"".join(r["combo"]): r["score"] for r in sampling.run(twice, toy["tf"], 4, 2, technique="distance", post=toy["post"], delta=1).collect()} == {"ab": 6, "ac": 4, "cd": 4, "ad": 2}
    assert round(sampling.inclusion_probability(10, 10), 6) == 0.651322
    for method in ("without_replacement", "top_slice", "poisson"):
        rows = sampling.sample(ranked, 5, 2, method=method).collect()
        assert method == "poisson" or len(rows) == 10
    assert sampling.sample(ranked.withColumn("half", F.col("doc_id") % 2), 3, 2, method="stratified", strata="half").count() == 6
    cells, used = sampling.adaptive(ranked, toy["tf"], 4, 2, 10, 4)
    assert 2 <= used <= 10 and cells.count() > 0
    both = sampling.combine(sampling.run(sampling.sample(ranked, 4, 4), toy["tf"], 4, 2), "all", 4)
    assert both.columns == ["combo", "level", "score", "n_samples"]


def test_closed_forms_are_of_the_given_tables(spark, tmp_path):
    d = str(tmp_path)
    spark.createDataFrame([(1, "x"), (1, "y"), (1, "y"), (2, "x"), (3, None)], "user_id long, event_type string").write.parquet(f"{d}/events.parquet")
    spark.createDataFrame([(1, 7), (2, 7), (3, 8)], "o_orderkey long, o_custkey long").write.parquet(f"{d}/orders.parquet")
    spark.createDataFrame([(20,), (34,)], "s_suppkey long").write.parquet(f"{d}/supplier.parquet")
    found = lambda q: sorted(map(tuple, q(spark, d).collect()))
    assert found(core.QUERIES["lattice_cells"]) == [("x", 1), ("x, y", 2), ("y", 1)]
    assert found(core.QUERIES["lattice_sizes"]) == [(0, 1, 0, 0), (0, 2, 0, 0), (0, 3, 0, 0), (1, 1, 1, 1), (1, 2, 0, 1), (1, 3, 0, 1), (2, 1, 2, 3), (2, 2, 1, 3), (2, 3, 0, 3)]
    assert found(core.QUERIES["inclusion_probability"]) == [(1, t, 1.0) for t in range(1, 11)] + [(2, t, round(1 - 0.5**t, 6)) for t in range(1, 11)]
    assert found(functions.QUERIES["fn_f15_combinatorics"]) == [(20, 6, "bc", 6, 15, 15), (34, 5, "ac", 5, 10, 10)]
