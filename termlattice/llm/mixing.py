"""Mixing sources to target weights by hash-threshold histograms.

Every row gets a fixed 36-bit hash. Words are summed by (source, top hash digits); the digit at which the running
sum passes the source's budget is the boundary bucket, and only its rows are summed again by the next digits.
After three rounds the budget is a single hash threshold per source, so rows are chosen by a comparison, without
a sort. Each histogram has at most sources x 4096 rows and is pre-aggregated before its shuffle.

The hash is that of doc_id. Rows whose doc_id is null or stands more than once are told apart by text and, where that is
equal too, by a running number, so that they don't share one fate.

Edge cases: a null text has size 0; rows with a null source form one source, the last in order; a source of size 0
has target 0 and takes nothing; very long texts count whole and are taken whole; rows equal in doc_id, source and text are
interchangeable (mixed_rows takes the other columns from one of them); columns beside doc_id, source and text, whatever
their names, aren't read, and mixed_rows returns them unchanged; an empty table gives no rows. The order of the sources is
settled in one task, which reads a row for each source.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ._common import WORD, same, shelve

WEIGHTS = (5, 2, 1)
SHARE, CAP = 1.5, 2.0
DIGITS, LEVELS = 12, 3


def size_of(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def hash_of(doc_id: Column) -> Column:
    """36 bits of MD5, the same in every engine."""
    key = F.md5(F.coalesce(doc_id.cast("string"), F.lit("")).cast("binary"))
    return F.conv(F.substring(key, 1, 9), 16, 10).cast("long")


def water_fill(totals: DataFrame, weights=WEIGHTS, share: float = SHARE, cap: float = CAP) -> DataFrame:
    """totals(source, source_size) -> also target: share of all words by weight, no source above cap times its size.

    One row per source; capped sources give their excess to the others by weight, which has a closed form: with
    sources in order of cap/weight, the level is the first at which the source at that place isn't capped."""
    by_name = Window.orderBy(F.col("source").asc_nulls_last())
    listed = F.array(*[F.lit(float(w)) for w in weights])
    ranked = totals.withColumn("_w", F.element_at(listed, (F.row_number().over(by_name) - 1) % len(weights) + 1)).withColumn("_cap", F.col("source_size") * cap)
    order = Window.orderBy(F.col("_cap") / F.col("_w"), F.col("source").asc_nulls_last())
    before, after = order.rowsBetween(Window.unboundedPreceding, -1), order.rowsBetween(0, Window.unboundedFollowing)
    every = order.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    level = (F.sum("source_size").over(every) * share - F.coalesce(F.sum("_cap").over(before), F.lit(0.0))) / F.sum("_w").over(after)
    ranked = ranked.withColumn("_level", level)
    found = F.first(F.when(F.col("_level") * F.col("_w") <= F.col("_cap"), F.col("_level")), ignorenulls=True).over(every)
    target = F.least(F.col("_cap"), F.coalesce(found * F.col("_w"), F.col("_cap")))
    return ranked.withColumn("target", target).drop("_w", "_cap", "_level")


def thresholds(sized: DataFrame, weights=WEIGHTS, share: float = SHARE, cap: float = CAP) -> DataFrame:
    """sized(source, size, h) -> one row per source: source, source_size, target, copies, threshold.

    A row of the source is taken copies times, and once more if its hash is below the threshold."""
    plan = water_fill(sized.groupBy("source").agg(F.sum("size").alias("source_size")), weights, share, cap)
    whole_copies = F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(0).cast("long")
    plan = plan.withColumn("copies", whole_copies).withColumn("_left", F.col("target") - F.col("copies") * F.col("source_size")).withColumn("_prefix", F.lit(0).cast("long"))
    plan = shelve(plan, "mix-plan")
    edge = plan.filter("_left > 0").select("source", "_left", "_prefix")
    for depth in range(LEVELS):
        shift = DIGITS * (LEVELS - 1 - depth)
        rows, p = sized.alias("r"), edge.alias("p")
        inside = rows.join(p, same(F.col("r.source"), F.col("p.source")) & (F.shiftright(F.col("r.h"), shift + DIGITS) == F.col("p._prefix")))
        sums = inside.groupBy(F.col("r.source").alias("source"), F.shiftright(F.col("r.h"), shift).alias("_bucket")).agg(F.sum("r.size").alias("_s"), F.first("p._left").alias("_left"))
        running = Window.partitionBy("source").orderBy("_bucket").rowsBetween(Window.unboundedPreceding, Window.currentRow)
        passed = sums.withColumn("_cum", F.sum("_s").over(running)).filter(F.col("_cum") > F.col("_left"))
        edge = passed.groupBy("source").agg(F.min(F.struct("_bucket", "_cum", "_s", "_left")).alias("e")).select(
            "source", (F.col("e._left") - (F.col("e._cum") - F.col("e._s"))).alias("_left"), F.col("e._bucket").alias("_prefix"), F.col("e._s").alias("_last")
        )
        edge = shelve(edge, "mix-edge")
    # the last bucket is one hash value: in, if that ends nearer the budget
    edge = edge.select(F.col("source").alias("_source"), (F.col("_prefix") + F.when(F.col("_last") - F.col("_left") < F.col("_left"), 1).otherwise(0)).alias("threshold"))
    return plan.join(edge, same(F.col("source"), F.col("_source")), "left").select("source", "source_size", "target", "copies", F.coalesce("threshold", F.lit(0)).cast("long").alias("threshold"))


def _hashed(docs: DataFrame) -> tuple[DataFrame, DataFrame | None]:
    """(doc_id, source, size, key, h) for each row, and the ids that are null or stand more than once (None: there are none)."""
    found = docs.select("doc_id", "source", size_of(F.col("text")).alias("size"), F.xxhash64("text").alias("key")).withColumn("row", F.monotonically_increasing_id())
    found = shelve(found, "mix-sizes")
    ids = found.groupBy("doc_id").agg(F.count(F.lit(1)).alias("n")).filter("n > 1 or doc_id is null").select(F.col("doc_id").alias("_tl_id"))
    ids = shelve(ids, "mix-shared")
    plain = found.withColumn("h", hash_of(F.col("doc_id"))).drop("row")
    if ids.isEmpty():
        return plain, None
    shared = same(F.col("doc_id"), F.col("_tl_id"))
    # running numbers of equal rows: within a partition of the input, and before it
    alike, part = ["doc_id", "source", "key"], F.shiftright("row", 33)
    rows = found.join(ids, shared, "left_semi").withColumn("part", part)
    sums = rows.groupBy(*alike, "part").agg(F.count(F.lit(1)).alias("k"))
    earlier = Window.partitionBy(*alike).orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    sums = sums.select(*[F.col(c).alias(f"_{c}") for c in (*alike, "part")], F.coalesce(F.sum("k").over(earlier), F.lit(0)).alias("before"))
    rows = rows.withColumn("place", F.row_number().over(Window.partitionBy(*alike, "part").orderBy("row")))
    on = [same(F.col(c), F.col(f"_{c}")) for c in (*alike, "part")]
    number = F.concat_ws("/", F.coalesce(F.col("doc_id").cast("string"), F.lit("")), F.col("key").cast("string"), (F.col("before") + F.col("place")).cast("string"))
    rows = rows.join(sums, on[0] & on[1] & on[2] & on[3]).withColumn("h", hash_of(number))
    columns = ["doc_id", "source", "size", "key", "h"]
    return shelve(plain.join(ids, shared, "left_anti").select(columns).unionByName(rows.select(columns)), "mix-hashed"), ids


def mix(docs: DataFrame, weights=WEIGHTS, share: float = SHARE, cap: float = CAP) -> DataFrame:
    """doc_id, size, source_size, target, taken, and the times the row is taken (copies)."""
    sized, _ = _hashed(docs)
    plan = thresholds(sized, weights, share, cap).alias("p")
    copies = F.col("p.copies") + F.when(F.col("r.h") < F.col("p.threshold"), 1).otherwise(0)
    return sized.alias("r").join(plan, same(F.col("r.source"), F.col("p.source"))).select(
        "r.doc_id", "r.size", "p.source_size", "p.target", (copies * F.col("r.size")).alias("taken"), copies.alias("copies")
    )


def mixed_rows(docs: DataFrame, weights=WEIGHTS, share: float = SHARE, cap: float = CAP) -> DataFrame:
    """The mix itself: every row of docs as often as it is taken, with the columns of docs."""
    sized, ids = _hashed(docs)
    plan = thresholds(sized, weights, share, cap).select(F.col("source").alias("_tl_source"), F.col("copies").alias("_tl_copies"), F.col("threshold").alias("_tl_threshold"))
    plan = shelve(plan, "mix-thresholds")  # a few rows of known size, so that the texts stay where they are
    taken = lambda h: (F.col("_tl_copies") + F.when(h < F.col("_tl_threshold"), 1).otherwise(0)).cast("int")
    repeated = lambda df, times: df.select(*[docs[c] for c in docs.columns], F.explode(F.array_repeat(F.lit(0), times)).alias("_tl_copy")).drop("_tl_copy")
    on_id = lambda df: same(df["doc_id"], F.col("_tl_id"))
    own = docs if ids is None else docs.join(ids, on_id(docs), "left_anti")
    out = repeated(own.join(plan, same(docs["source"], F.col("_tl_source"))), taken(hash_of(docs["doc_id"])))
    if ids is None:
        return out
    # equal rows are taken together as often as all of them are
    rows = sized.join(ids, on_id(sized), "left_semi").join(plan, same(F.col("source"), F.col("_tl_source")))
    sums = rows.groupBy("doc_id", "source", "key").agg(F.sum(taken(F.col("h"))).cast("int").alias("_tl_times"))
    sums = sums.select(F.col("doc_id").alias("_tl_id"), F.col("source").alias("_tl_source"), F.col("key").alias("_tl_key"), "_tl_times")
    once = docs.join(ids, on_id(docs), "left_semi").dropDuplicates(["doc_id", "source", "text"])
    met = same(docs["doc_id"], F.col("_tl_id")) & same(docs["source"], F.col("_tl_source")) & (F.xxhash64(docs["text"]) == F.col("_tl_key"))
    return out.unionByName(repeated(once.join(sums, met), F.col("_tl_times")))
