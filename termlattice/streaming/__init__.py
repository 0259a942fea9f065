"""Streams of documents and events: the sums of the methods kept up to date, windows, sessions, joins, state.

Each function runs a stream from a folder of Parquet files with the trigger "available now" and returns what its sink
holds, so that it equals a batch query over the same files. Checkpoints and sinks lie in the shared folder of the session,
or where out says."""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..operators import corpus, correlation
from ..schemas import shared_folder

TERM_FREQ = "doc_id bigint, term string, f bigint"
PAIR_SUMS = "term_a string, term_b string, q decimal(38,0), s decimal(38,0)"


def source(spark: SparkSession, path: str, files_per_trigger: int = 1, glob: str | None = None) -> DataFrame:
    """A folder of Parquet files as a stream; its schema is that of the files there."""
    named = {"pathGlobFilter": glob} if glob else {}
    schema = spark.read.options(**named).parquet(path).schema
    return spark.readStream.schema(schema).options(maxFilesPerTrigger=files_per_trigger, **named).parquet(path)


def place(spark: SparkSession, out: str | None, tag: str) -> str:
    return f"{out}/{tag}" if out else f"{shared_folder(spark)}/stream-{tag}-{uuid.uuid4().hex}"


def drained(stream: DataFrame, out: str | None, tag: str, mode: str = "append") -> DataFrame:
    """Runs to the end of what is there. append goes to Parquet; complete keeps the last full result. What earlier runs with the
    same out have stored belongs to the result, also where a run finds nothing new."""
    spark = stream.sparkSession
    path = place(spark, out, tag)
    writer = stream.writeStream.option("checkpointLocation", f"{path}/checkpoint").trigger(availableNow=True)
    if mode == "append":
        writer.outputMode("append").format("parquet").start(f"{path}/rows").awaitTermination()
        return spark.read.schema(stream.schema).parquet(f"{path}/rows")

    def keep(batch: DataFrame, n: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/rows/batch={n}")

    writer.outputMode(mode).foreachBatch(keep).start().awaitTermination()
    last = _last_batch(spark, f"{path}/rows")
    if last is None:
        return spark.createDataFrame([], stream.schema)
    if mode == "complete":
        return spark.read.schema(stream.schema).parquet(f"{path}/rows/batch={last}")
    return spark.read.schema(stream.schema).parquet(f"{path}/rows").select(stream.columns)


def _last_batch(spark: SparkSession, path: str) -> int | None:
    """The highest batch that was written whole, by the file system of the path."""
    folder = spark._jvm.org.apache.hadoop.fs.Path(path)
    files = folder.getFileSystem(spark._jsc.hadoopConfiguration())
    if not files.exists(folder):
        return None
    named = [(x.getPath().getName(), x.getPath()) for x in files.listStatus(folder)]
    done = [int(name.removeprefix("batch=")) for name, at in named if name.startswith("batch=") and files.exists(spark._jvm.org.apache.hadoop.fs.Path(at, "_SUCCESS"))]
    return max(done, default=None)


def to_memory(stream: DataFrame, name: str, mode: str = "append", every: str | None = None) -> DataFrame:
    """The named in-memory table of a stream, for looking at small results; every: a processing-time trigger instead of one run
    over what is there."""
    trigger = {"processingTime": every} if every else {"availableNow": True}
    query = stream.writeStream.outputMode(mode).format("memory").queryName(name).trigger(**trigger).start()
    if every:
        query.processAllAvailable()
        query.stop()
    else:
        query.awaitTermination()
    return stream.sparkSession.table(name)


def _per_batch(stream: DataFrame, out: str | None, tag: str, schema: str, make: Callable[[DataFrame], DataFrame]) -> str:
    """Writes make(batch) of every batch under its number: a batch that runs again after a failure replaces itself."""
    path = place(stream.sparkSession, out, tag)
    stream.writeStream.option("checkpointLocation", f"{path}/checkpoint").trigger(availableNow=True).foreachBatch(lambda b, n: make(b).write.mode("overwrite").parquet(f"{path}/rows/batch={n}")).start().awaitTermination()
    return path


def incremental_tf(spark: SparkSession, src: str, out: str | None = None, glob: str | None = None) -> DataFrame:
    """Term frequencies of documents as they arrive; no state, since a document comes whole."""
    path = _per_batch(source(spark, src, glob=glob).select("doc_id", "text"), out, "tf", TERM_FREQ, corpus.term_freq)
    return spark.read.schema(TERM_FREQ).parquet(f"{path}/rows").select("doc_id", "term", "f")


def incremental_sums(spark: SparkSession, src: str, terms: list[str], out: str | None = None, glob: str | None = None) -> tuple[DataFrame, DataFrame]:
    """(sums, number of documents): products and totals of every batch, added up; correlations follow from correlation.rho."""
    docs = source(spark, src, glob=glob).select("doc_id", "text")
    path = place(spark, out, "sums")

    def add(batch: DataFrame, n: int) -> None:
        batch.persist()
        correlation.one_pass(corpus.term_freq(batch, only=terms)).write.mode("overwrite").parquet(f"{path}/rows/batch={n}")
        batch.agg(F.count(F.lit(1)).alias("n")).write.mode("overwrite").parquet(f"{path}/count/batch={n}")
        batch.unpersist()

    docs.writeStream.option("checkpointLocation", f"{path}/checkpoint").trigger(availableNow=True).foreachBatch(add).start().awaitTermination()
    parts = spark.read.schema(PAIR_SUMS).parquet(f"{path}/rows")
    sums = parts.groupBy("term_a", "term_b").agg(F.sum("q").cast("decimal(38,0)").alias("q"), F.sum("s").cast("decimal(38,0)").alias("s"))
    return sums, spark.read.schema("n bigint").parquet(f"{path}/count").agg(F.sum("n").alias("n"))


def events(spark: SparkSession, src: str, watermark: str | None = "1 hour", **options) -> DataFrame:
    """ts as an instant in UTC, whatever zone the session has."""
    stream = source(spark, src, **options)
    if dict(stream.dtypes)["ts"] == "timestamp_ntz":
        stream = stream.withColumn("ts", F.to_utc_timestamp(F.col("ts").cast("timestamp"), "UTC"))
    return stream.withWatermark("ts", watermark) if watermark else stream




def tumbling(spark, src, out=None, length: str = "1 day", mode: str = "complete", **options) -> DataFrame:
    """Counts by day and type; in append mode only windows that the watermark has closed."""
    w = events(spark, src, **options).groupBy(F.window("ts", length).alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"))
    return drained(w.select(F.col("w.start").alias("start"), "event_type", "n"), out, "tumbling", mode)


def sliding(spark, src, out=None, length: str = "1 day", slide: str = "6 hours", **options) -> DataFrame:
    w = events(spark, src, **options).groupBy(F.window("ts", length, slide).alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"))
    return drained(w.select(F.col("w.start").alias("start"), "event_type", "n"), out, "sliding", "complete")


def sessions(spark, src, out=None, gap: str = "6 hours", **options) -> DataFrame:
    w = events(spark, src, **options).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n"))
    return drained(w.select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n"), out, "sessions", "complete")


def trending_pairs(spark, src, out=None, length: str = "1 day", **options) -> DataFrame:
    """Combinations of level 2 in windows: a document is a user in a window, its terms the event types seen there."""
    per = events(spark, src, **options).groupBy(F.window("ts", length).alias("w"), "user_id").agg(F.sort_array(F.collect_set("event_type")).alias("t"))
    docs = drained(per.select(F.col("w.start").alias("start"), "user_id", "t"), out, "trending", "complete")
    first = docs.select("start", "t", F.posexplode("t").alias("i", "a"))
    pairs = first.select("start", "a", F.explode(F.slice("t", F.col("i") + 2, F.size("t"))).alias("b"))
    return pairs.groupBy("start", F.concat_ws(", ", "a", "b").alias("combination")).agg(F.count(F.lit(1)).alias("n_docs"))


def closed_windows(spark, src, out=None, **options) -> DataFrame:
    """Append mode: each closed window once; rows later than the watermark are left out."""
    return tumbling(spark, src, out, mode="append", **options)


def deduplicated(spark, src, out=None, within: bool = False, **options) -> DataFrame:
    stream = events(spark, src, **options)
    once = stream.dropDuplicatesWithinWatermark(["event_id"]) if within else stream.dropDuplicates(["event_id", "ts"])
    return drained(once.select("event_id", "user_id", "event_type"), out, "dedup")


def static_join(spark, src, static: DataFrame, out=None, **options) -> DataFrame:
    """Stream rows with a table; Spark broadcasts the table while it is below its threshold."""
    joined = events(spark, src, None, **options).join(static, F.col("user_id") == F.col("c_custkey"))
    return drained(joined.select("event_id", "c_custkey", "c_mktsegment"), out, "static")


def interval_join(spark, src, out=None, how: str = "inner", within: str = "1 day", **options) -> DataFrame:
    """Click, then purchase of the same user within a day: two watermarks bound the state."""
    clicks = events(spark, src, **options).filter("event_type = 'click'").select(F.col("event_id").alias("click"), F.col("user_id").alias("u"), F.col("ts").alias("t0"))
    buys = events(spark, src, **options).filter("event_type = 'purchase'").select(F.col("event_id").alias("purchase"), "user_id", "ts")
    on = (F.col("u") == F.col("user_id")) & (F.col("ts") > F.col("t0")) & (F.col("ts") <= F.col("t0") + F.expr(f"interval {within}"))
    return drained(clicks.join(buys, on, how).select("click", "purchase"), out, f"interval-{how}")


def running_totals(spark, src, out=None, **options) -> DataFrame:
    """Custom state: number and sum of values of each user; the last row of a user is the total."""

    def add(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        n, total = state.get if state.exists else (0, 0.0)
        for frame in frames:
            n, total = n + len(frame), total + float(frame["value"].sum())
        state.update((n, total))
        yield pd.DataFrame({"user_id": [key[0]], "n": [n], "total": [total]})

    kind = "user_id long, n long, total double"
    totals = events(spark, src, None, **options).groupBy("user_id").applyInPandasWithState(add, kind, "n long, total double", "update", GroupStateTimeout.NoTimeout)
    return drained(totals, out, "state", "update").groupBy("user_id").agg(F.max("n").alias("n"), F.round(F.max_by("total", "n"), 4).alias("total"))


def per_document_counter(spark, src, out=None, **options) -> DataFrame:
    """The newer processor interface with state in RocksDB: how many events of each user so far."""
    from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

    class Counter(StatefulProcessor):
        def init(self, handle: StatefulProcessorHandle) -> None:
            self.seen = handle.getValueState("seen", "n long")

        def handleInputRows(self, key, rows, timerValues) -> Iterator[pd.DataFrame]:
            n = self.seen.get()[0] if self.seen.exists() else 0
            for frame in rows:
                n += len(frame)
            self.seen.update((n,))
            yield pd.DataFrame({"user_id": [key[0]], "n": [n]})

        def close(self) -> None:
            pass

    name = "spark.sql.streaming.stateStore.providerClass"
    before = spark.conf.get(name)
    spark.conf.set(name, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        counted = events(spark, src, None, **options).groupBy("user_id").transformWithStateInPandas(Counter(), "user_id long, n long", "update", "none")
        return drained(counted, out, "rocks", "update").groupBy("user_id").agg(F.max("n").alias("n"))
    finally:
        spark.conf.set(name, before)
