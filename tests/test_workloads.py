"""The behaviour the reference reports, as far as it can be asserted on small tables; and streams that stop and go on."""

import shutil

from pyspark.sql import functions as F

from termlattice import streaming
from termlattice.operators import corpus, correlation, cube, matching, measures, sampling, select
from termlattice.plans import workloads
from termlattice.queries import streams
from termlattice.sources import load, read_docs, threads, turns

SF = "/root/testdata/sf0.01"


def test_few_samples_reach_high_accuracy(spark):
    """On the text collections, at both levels, within five samples; both engines find the same on every stand-in. Baskets hold 64
    parts nearly evenly, so their samples have other keywords than the whole and show few of its sets."""
    found = workloads.w12(spark, SF, size=100, d=1000).orderBy("collection", "level", "i").collect()
    for collection in workloads.SAMPLED:
        for level in (2, 3):
            pct = [r["pct"] for r in found if (r["collection"], r["level"]) == (collection, level)]
            assert len(pct) == 10 and pct == sorted(pct) and pct[-1] <= 100
            assert collection == "baskets" or pct[4] >= 80
    assert [tuple(r) for r in found] == [tuple(r) for r in workloads.w13(spark, SF, size=100, d=1000).orderBy("collection", "level", "i").collect()]


def test_sampled_suggestions_are_those_of_the_full_run(spark):
    tf = corpus.term_freq(load(spark, SF, "documents")).cache()
    ranked = select.rank_documents(tf, None, 1000).cache()
    kw = select.top_keywords(tf, 8)
    full = matching.listed(cube.level(matching.keyword_table("single", tf, kw), 2), 5)
    drawn = sampling.weights(sampling.draw(ranked, 10, 200))
    part = matching.listed(sampling.combine(sampling.run(drawn, tf, 8, 2)), 5)
    assert measures.rank_shift(full, part).count() >= 4


def test_inclusion_probability_holds(spark):
    ranked = spark.range(1, 201).select(F.col("id").alias("doc_id"), F.lit(1.0).alias("score"), F.col("id").cast("int").alias("rank"))
    seen = sampling.draw(ranked, 10, 20).select("doc_id").distinct().count() / 200
    assert abs(seen - sampling.inclusion_probability(200, 200)) < 0.08
    poisson = sampling.sample(ranked, 50, 20, method="poisson").agg(F.sum("weight")).first()[0]
    assert abs(poisson / 50 - 20) < 3


def test_oracle_free_measures(spark):
    runs = spark.createDataFrame([("cube", "x", 10.0, 2, 1.0), ("cube", "x", 100.0, 2, 10.0), ("apriori", "x", 10.0, 2, 2.0), ("apriori", "x", 100.0, 2, 200.0), ("cube", "y", 10.0, 2, 1.0)], "engine string, collection string, d double, level int, seconds double")
    slopes = {(r["engine"], r["collection"]): r["slope"] for r in measures.growth(runs).collect()}
    assert slopes["cube", "x"] == 1.0 and slopes["apriori", "x"] == 2.0
    assert {(r["collection"], r["d"]): r["ratio"] for r in measures.ratio(runs).collect()}["x", 100.0] == 0.05
    assert {r["engine"]: r["cv"] for r in measures.stability(runs).collect()}["cube"] > 0.5
    assert measures.gain(runs.filter("d = 100"), runs.filter("d = 10")).collect()[0]["gain"] in (10.0, 100.0)


def test_technique_times_and_quality_are_reported(spark):
    rows = {r["technique"]: r for r in workloads.w15(spark, SF).collect()}
    assert set(rows) == {"single", "distance", "correlation"} and all(r["seconds"] > 0 and 0 <= r["accurate"] <= 1 for r in rows.values())


def test_conversations_and_formats(spark, tmp_path):
    talk = load(spark, SF, "conversations")
    assert turns(talk).select("doc_id").distinct().count() == talk.count()
    assert threads(talk).count() == talk.select("conv_id").distinct().count()
    docs = spark.createDataFrame([(1, 'a "b"\nc'), (2, "d, e")], "doc_id long, text string")
    for kind in ("parquet", "orc", "json", "csv"):
        docs.write.format(kind).options(**({"header": True, "escape": '"'} if kind == "csv" else {})).save(str(tmp_path / kind))
        assert sorted(map(tuple, read_docs(spark, str(tmp_path / kind), kind).collect())) == [(1, 'a "b"\nc'), (2, "d, e")]
    (tmp_path / "t").mkdir()
    (tmp_path / "t" / "x.txt").write_text("whole\nfile")
    assert [r["text"] for r in read_docs(spark, str(tmp_path / "t"), "text").collect()] == ["whole\nfile"]


def test_stream_stops_and_goes_on(spark, tmp_path):
    """Documents in two parts, the second after a restart from the checkpoint, in either order: sums equal the batch."""
    docs = load(spark, SF, "documents").select("doc_id", "text")
    terms = ["that", "with"]
    want = {(r["term_a"], r["term_b"]): (int(r["q"]), r["s"]) for r in correlation.one_pass(corpus.term_freq(docs, only=terms)).collect()}
    for order in ((0, 1), (1, 0)):
        src, out = tmp_path / f"src{order[0]}", tmp_path / f"out{order[0]}"
        for part in order:
            docs.filter(F.pmod("doc_id", F.lit(2)) == part).coalesce(1).write.mode("append").parquet(str(src))
            sums, n = streaming.incremental_sums(spark, str(src), terms, str(out))
            tf = streaming.incremental_tf(spark, str(src), str(out))
        assert {(r["term_a"], r["term_b"]): (int(r["q"]), r["s"]) for r in sums.collect()} == want
        assert n.first()["n"] == docs.count()
        assert sorted(map(tuple, tf.collect())) == sorted(map(tuple, corpus.term_freq(docs).collect()))


def test_restart_without_new_files_keeps_the_result(spark, tmp_path):
    """Complete and update mode: a second run with nothing new gives the stored rows, a third with new files all of them."""
    kind = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"
    rows = load(spark, SF, "events").limit(60).select(*[c.split()[0] for c in kind.split(", ")])
    src, out = str(tmp_path / "src"), str(tmp_path / "out")
    rows.coalesce(1).write.parquet(src)
    every = (streaming.tumbling, streaming.sliding, streaming.sessions, streaming.trending_pairs, streaming.running_totals)
    got = lambda f: sorted(map(str, f(spark, src, out).collect()))
    first = [got(f) for f in every]
    assert all(first) and [got(f) for f in every] == first
    total = streaming.tumbling(spark, src, out).agg(F.sum("n")).first()[0]
    rows.withColumn("event_id", F.col("event_id") + 10**6).coalesce(1).write.mode("append").parquet(src)
    assert streaming.tumbling(spark, src, out).agg(F.sum("n")).first()[0] == 2 * total


def test_late_rows_and_repeats(spark, tmp_path):
    kind = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"
    rows = lambda *x: spark.createDataFrame(x, "event_id long, t string, user_id long, event_type string, value double, props string").withColumn("ts", F.to_timestamp("t")).select(*[c.split()[0] for c in kind.split(", ")])
    src, out = str(tmp_path / "src"), str(tmp_path / "out")
    rows((1, "2024-01-01 10:00:00", 1, "view", 1.0, ""), (1, "2024-01-01 10:00:00", 1, "view", 1.0, ""), (2, "2024-01-03 12:00:00", 1, "view", 1.0, "")).coalesce(1).write.parquet(src)
    assert streaming.deduplicated(spark, src).count() == 2 and streaming.deduplicated(spark, src, within=True).count() == 2
    first = streaming.closed_windows(spark, src, out)
    assert [(str(r["start"])[:10], r["n"]) for r in first.collect()] == [("2024-01-01", 2)]
    rows((3, "2024-01-01 11:00:00", 1, "view", 1.0, ""), (4, "2024-01-05 00:00:00", 1, "view", 1.0, "")).coalesce(1).write.mode("append").parquet(src)
    again = streaming.closed_windows(spark, src, out)
    assert sorted((str(r["start"])[:10], r["n"]) for r in again.collect()) == [("2024-01-01", 2), ("2024-01-03", 1)]
    shutil.rmtree(src)


def test_rate_limited_rows_stay_off_the_driver(spark):
    """The result is as long as the table, so it lies in files."""
    found = streams.QUERIES["stream_rate_limited"](spark, SF)
    assert found.inputFiles()
    assert sorted(map(tuple, found.collect())) == sorted(map(tuple, load(spark, SF, "events").select("event_id", "event_type").collect()))


def test_memory_sink_and_modes(spark, tmp_path):
    load(spark, SF, "events").repartition(3).write.parquet(str(tmp_path / "e"))
    counts = streaming.events(spark, str(tmp_path / "e"), None).groupBy("event_type").count()
    want = sorted(map(tuple, load(spark, SF, "events").groupBy("event_type").count().collect()))
    assert sorted(map(tuple, streaming.to_memory(counts, "all_counts", "complete").collect())) == want
    assert sorted(map(tuple, streaming.to_memory(counts, "all_counts2", "complete", "1 second").collect())) == want
    assert streaming.to_memory(counts, "updates", "update").count() >= len(want)
    assert streaming.to_memory(streaming.source(spark, str(tmp_path / "e"), 2), "rows").count() == load(spark, SF, "events").count()


def test_sinks_and_bucketed_tables(spark, tmp_path):
    from termlattice.sources import save_table, write

    cells = spark.createDataFrame([(["a", "b"], 2, 1.0), (["a", "c"], 2, 3.0)], "combo array<string>, level int, score double")
    for kind in ("parquet", "orc", "json", "csv"):
        write(cells, str(tmp_path / kind), kind)
        assert spark.read.format(kind).options(header=True).load(str(tmp_path / kind)).count() == 2
    write(cells, str(tmp_path / "by"), by="level")
    write(cells, "", "noop")
    tf = corpus.term_freq(load(spark, SF, "documents"))
    try:
        save_table(tf, "tf_bucketed", 4, "doc_id")
        plan = spark.table("tf_bucketed").groupBy("doc_id").agg(F.sum("f"))._jdf.queryExecution().executedPlan().toString()
        assert "Exchange" not in plan
    finally:
        spark.sql("drop table if exists tf_bucketed")


def test_outer_interval_join(spark, tmp_path):
    load(spark, SF, "events").write.parquet(str(tmp_path / "e"))
    inner = streaming.interval_join(spark, str(tmp_path / "e")).count()
    outer = streaming.interval_join(spark, str(tmp_path / "e"), how="leftOuter")
    assert outer.filter("purchase is not null").count() == inner


def test_windows_equal_their_pandas_twin(spark):
    """Minimal windows, by the native expression and one document at a time in pandas."""
    import __spark_entry__ as entry

    queries = entry.queries()
    own, twin = (sorted(map(tuple, queries[n](spark, SF).select("combination", "score").collect())) for n in ("udf_u4_native_twin", "udf_u4_apply_in_pandas"))
    assert own == twin and own
