"""Cost and accuracy: times and their shape, sampling accuracy, overlap and judged quality of lists."""

from __future__ import annotations

import time
from collections.abc import Callable
from statistics import median

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

TIMES = "label string, phase string, seconds double, rows long"


def timed(label: str, build: Callable[[], DataFrame], phase: str = "all", repeats: int = 1, warm: int = 0) -> tuple[str, str, float, int]:
    """Builds the frame, sends it to the noop sink; the median of the repeats, after warm runs that don't count, and the rows."""
    took = []
    for k in range(warm + repeats):
        start = time.perf_counter()
        df = build()
        df.write.format("noop").mode("overwrite").save()
        if k >= warm:
            took.append(time.perf_counter() - start)
    return label, phase, median(took), df.count()


def times_frame(spark: SparkSession, rows: list) -> DataFrame:
    return spark.createDataFrame(rows, TIMES)


def phases(label: str, extract: Callable[[], DataFrame], compute: Callable[[DataFrame], DataFrame]) -> list[tuple]:
    """Extraction of the restricted frequencies apart from what is computed on them."""
    from ..schemas import settle

    start = time.perf_counter()
    kept = settle(extract(), "phase")
    rows = [(label, "extract", time.perf_counter() - start, kept.count())]
    return [*rows, timed(label, lambda: compute(kept), "compute")]


def passes(engine: str, levels: int) -> int:
    """Passes over the restricted data: one for the cube, one for each level for Apriori."""
    return levels if engine == "apriori" else 1


def scans(df: DataFrame) -> int:
    """File scans in the physical plan."""
    plan = df._jdf.queryExecution().executedPlan().toString()
    return plan.count("FileScan") + plan.count("BatchScan")


def growth(df: DataFrame) -> DataFrame:
    """(engine, collection, d, seconds) -> slope of log seconds over log d: 1 is linear, 2 quadratic."""
    return df.groupBy("engine", "collection").agg(F.round(F.regr_slope(F.log("seconds"), F.log("d")), 6).alias("slope"))


def stability(df: DataFrame) -> DataFrame:
    """(engine, collection, seconds) -> spread relative to the mean; lower is steadier."""
    return df.groupBy("engine").agg(F.round(F.try_divide(F.stddev_pop("seconds"), F.avg("seconds")), 6).alias("cv"))


def ratio(df: DataFrame) -> DataFrame:
    """(engine, collection, d, level, seconds) -> cube seconds over Apriori seconds."""
    wide = df.groupBy("collection", "d", "level").pivot("engine", ["cube", "apriori"]).agg(F.min("seconds"))
    return wide.select("collection", "d", "level", F.round(F.try_divide(F.col("cube"), F.col("apriori")), 6).alias("ratio"))


def gain(full: DataFrame, sampled: DataFrame) -> DataFrame:
    """Seconds of the full run over seconds of the sampled one."""
    both = full.select("engine", "collection", F.col("seconds").alias("a")).join(sampled.select("engine", "collection", F.col("seconds").alias("b")), ["engine", "collection"])
    return both.select("engine", "collection", F.round(F.try_divide(F.col("a"), F.col("b")), 6).alias("gain"))


def sampling_accuracy(full: DataFrame, per_sample: DataFrame, tau: int, denominator: str = "found", lattice_cells: int | None = None) -> DataFrame:
    """(i, found, total, pct): sets of the full run that samples 1 to i have shown."""
    spark = full.sparkSession
    first = per_sample.groupBy("combo").agg(F.min("sample_id").alias("i"))
    seen = full.select("combo").distinct().join(first, "combo").groupBy("i").agg(F.count(F.lit(1)).alias("new"))
    every = spark.range(1, tau + 1).select(F.col("id").cast("int").alias("i"))
    total = full.select("combo").distinct().count() if denominator == "found" else lattice_cells
    steps = every.join(seen, "i", "left").withColumn("found", F.coalesce(F.sum("new").over(Window.orderBy("i")), F.lit(0)))
    return steps.select("i", "found", F.lit(total).cast("long").alias("total"), F.round(F.try_divide(100.0 * F.col("found"), F.lit(float(total))), 6).alias("pct"))


def samples_to(accuracy: DataFrame, targets: list[float]) -> DataFrame:
    """(target_pct, samples): how many samples until each accuracy; null if never."""
    cases = [F.min(F.when(F.col("pct") >= t, F.col("i"))).alias(f"t{k}") for k, t in enumerate(targets)]
    one = accuracy.agg(*cases)
    rows = F.array(*[F.struct(F.lit(float(t)).alias("target_pct"), F.col(f"t{k}").alias("samples")) for k, t in enumerate(targets)])
    return one.select(F.inline(rows))


def overlap(a: DataFrame, b: DataFrame, n: int = 10) -> DataFrame:
    """(query, shared, share, jaccard) of the first n of two lists; share is of the longer list. Queries in either list count."""
    left, right = a.filter(F.col("rank") <= n).select("query", "combination"), b.filter(F.col("rank") <= n).select("query", "combination")
    marked = left.withColumn("in_a", F.lit(1)).join(right.withColumn("in_b", F.lit(1)), ["query", "combination"], "full")
    sums = marked.groupBy("query").agg(F.count(F.col("in_a") + F.col("in_b")).alias("shared"), F.count("in_a").alias("na"), F.count("in_b").alias("nb"), F.count(F.lit(1)).alias("both"))
    return sums.select("query", "shared", F.round(F.try_divide(F.col("shared").cast("double"), F.greatest("na", "nb")), 6).alias("share"), F.round(F.try_divide(F.col("shared").cast("double"), F.col("both")), 6).alias("jaccard"))


def majority_accuracy(recs: DataFrame, judgements: DataFrame) -> DataFrame:
    """(query, technique, share_useful, accurate): a list is accurate if more than half of it is useful; unjudged is not."""
    judged = recs.join(judgements, ["query", "combination"], "left")
    share = F.avg(F.coalesce("useful", F.lit(0)).cast("double"))
    return judged.groupBy("query", "technique").agg(F.round(share, 6).alias("share_useful"), (share > 0.5).alias("accurate"))


def label_judgements(recs: DataFrame, tf: DataFrame, ranked: DataFrame, labels: DataFrame) -> DataFrame:
    """(query, combination, useful): a stand-in for human judges. A set is useful when most labelled documents among the
    query's best that hold all its terms have quality 1; without such a document it isn't."""
    distinct = recs.select("query", "combination", "combo").distinct()
    terms = distinct.select("query", "combination", F.size("combo").alias("n"), F.explode("combo").alias("term"))
    docs = ranked.select("query", "doc_id").join(labels.select("doc_id", "quality"), "doc_id")
    held = terms.join(tf.select("doc_id", "term"), "term").join(docs, ["query", "doc_id"])
    whole = held.groupBy("query", "combination", "n", "doc_id").agg(F.count(F.lit(1)).alias("met"), F.max("quality").alias("quality")).filter("met = n")
    good = whole.groupBy("query", "combination").agg((F.avg(F.col("quality").cast("double")) > 0.5).cast("int").alias("useful"))
    return distinct.select("query", "combination").join(good, ["query", "combination"], "left").select("query", "combination", F.coalesce("useful", F.lit(0)).alias("useful"))


def rank_shift(full: DataFrame, sampled: DataFrame) -> DataFrame:
    """(combination, rank_full, rank_sampled, shift) of sets in both lists."""
    a, b = full.select("combination", F.col("rank").alias("rank_full")), sampled.select("combination", F.col("rank").alias("rank_sampled"))
    return a.join(b, "combination").withColumn("shift", F.abs(F.col("rank_full") - F.col("rank_sampled")))


def counters(generated: DataFrame, kept_corr: DataFrame, kept_threshold: DataFrame, engine: str, level: int) -> DataFrame:
    """One row of work counters of a cube run."""
    counts = [x.select("combo").distinct().count() for x in (generated, kept_corr, kept_threshold)]
    row = [(engine, level, passes(engine, level), *counts, counts[0] - counts[2])]
    return generated.sparkSession.createDataFrame(row, "engine string, level int, passes int, generated long, kept_corr long, kept_threshold long, pruned long")
