"""Exact duplicates by content-defined chunk recipes.

A text is cut where its own content says so, each chunk becomes an identifier, and texts are equal when their ordered
identifier lists are. Long texts stay where they are: what moves is 8 bytes a chunk, and for the chunk dictionary the
chunk's length and SHA-256, by which an identifier is verified to stand for one chunk only. Texts that touch an
identifier found to be shared by different chunks are compared by SHA-256 as well.

Edge cases: null counts as the empty text, whose recipe is the empty list; of equal texts the row with the largest
doc_id stays (null lowest; of repeated rows with that doc_id one, by a row number fixed when the recipes are written); very
long texts are read whole; columns beside doc_id and text, whatever their names, are not read, and survivors() returns them
unchanged.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ._common import shelve, whole

#: Chunks of 512 to 4096 characters, which end after a word whose last two characters are a vowel or even digit and one of
#: a to h or 0 to 3, or after an ideographic stop; text without any of these is cut at 4096.
CUTS = r"(?s).{512,4094}?(?:[aeiouéèä02468][a-h0-3][.,;:!?]?\s|[。！？]|\z)|.{1,4096}"


def recipe(text: Column) -> Column:
    """Ordered list of (id, length, sha) of the chunks."""
    return F.transform(F.regexp_extract_all(text, F.lit(CUTS), F.lit(0)), lambda c: F.struct(F.xxhash64(c).alias("id"), F.length(c).alias("n"), F.unhex(F.sha2(c, 256)).alias("sha")))


def collided(recipes: DataFrame) -> DataFrame:
    """Identifiers that stand for more than one chunk: (id). Verified by length and SHA-256; practically empty."""
    each = recipes.select(F.explode("recipe").alias("c"))
    return each.groupBy(F.col("c.id").alias("id")).agg(F.min("c.sha").alias("a"), F.max("c.sha").alias("b"), F.min("c.n").alias("m"), F.max("c.n").alias("n")).filter("a <> b or m <> n").select("id")


def classes(docs: DataFrame) -> DataFrame:
    """doc_id, keep_id, group_size, kept, text_sha256 for every row."""
    text = whole()
    cols = [F.col("doc_id"), F.sha2(text, 256).alias("text_sha256"), recipe(text).alias("recipe")]
    recipes = shelve(docs.select(*cols).withColumn("row", F.monotonically_increasing_id()), "recipes")
    bad = shelve(collided(recipes), "collided")
    rows = recipes.select("doc_id", "row", "text_sha256", F.col("recipe.id").alias("ids"), F.lit("").alias("apart"))
    if not bad.isEmpty():
        touched = recipes.select("row", F.explode("recipe.id").alias("id")).join(bad, "id", "left_semi").select("row").distinct().withColumn("hit", F.lit(True))
        rows = rows.join(touched, "row", "left").withColumn("apart", F.when(F.col("hit"), F.col("text_sha256")).otherwise("")).drop("hit")
    groups = rows.groupBy("ids", "apart").agg(F.max(F.struct("doc_id", "row")).alias("best"), F.count(F.lit(1)).alias("group_size")).filter("group_size > 1")
    out = rows.join(groups, ["ids", "apart"], "left")
    alone = F.col("best").isNull()
    return out.select(
        "doc_id",
        F.when(alone, F.col("doc_id")).otherwise(F.col("best.doc_id")).alias("keep_id"),
        F.coalesce("group_size", F.lit(1)).cast("long").alias("group_size"),
        (alone | (F.col("best.row") == F.col("row"))).alias("kept"),
        "text_sha256",
    )


def survivors(docs: DataFrame) -> DataFrame:
    """docs without the rows that classes() drops, its columns unchanged."""
    found = shelve(classes(docs).select("doc_id", "kept", "text_sha256"), "exact-classes")
    ids = lambda which: found.filter(which).select(F.col("doc_id").alias("_tl_id")).distinct()
    dropped = shelve(ids("not kept"), "exact-dropped")
    on_id = docs["doc_id"].eqNullSafe(F.col("_tl_id"))
    both = dropped.alias("d").join(ids("kept").alias("k"), F.col("d._tl_id").eqNullSafe(F.col("k._tl_id")), "left_semi")
    if both.isEmpty():
        return docs.join(dropped, on_id, "left_anti")
    # repeated rows, or ids that several texts share: ids and texts decide together, and one of equal rows stays
    pairs = lambda which: found.filter(which).select(F.col("doc_id").alias("_tl_id"), F.col("text_sha256").alias("_tl_sha")).distinct()
    gone, kept = pairs("not kept").alias("g"), pairs("kept").alias("k")
    repeated = shelve(gone.join(kept, F.col("g._tl_id").eqNullSafe(F.col("k._tl_id")) & (F.col("g._tl_sha") == F.col("k._tl_sha")), "left_semi").select("_tl_id", "_tl_sha"), "exact-repeated")
    on_text = on_id & (F.sha2(F.coalesce(docs["text"], F.lit("")), 256) == F.col("_tl_sha"))
    once = docs.join(repeated, on_text, "left_semi").dropDuplicates(["doc_id", "text"])
    return docs.join(shelve(pairs("not kept"), "exact-gone"), on_text, "left_anti").unionByName(once)
