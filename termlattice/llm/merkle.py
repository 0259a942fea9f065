"""Document fingerprints: a Merkle tree over paragraphs, sections and chapters.

Leaves are paragraphs (lines); a paragraph longer than 96 characters is cut at places its content chooses, so that an
edit moves only the leaves around it. Runs of leaves that end after one whose hash ends in 0 or 8 form sections, runs of
sections chapters, by the same rule and of at most 64. Every node is the SHA-256 of its level and of the whole hashes below
it, the root that of the chapters: equal roots mean equal texts. Differing chapters, then sections, then leaves, locate edits.

Fingerprint: root, "/", and for each chapter the first 8 digits of its hash, ":", and its sections, each as 8 digits, "=", 8
digits for each leaf, ".". Likeness: of two fingerprints, 2 * common / (a + b) over the distinct 8 digits of leaves; 1 for two
texts without any leaf.

The order of documents is found on ids and hashes alone. A text then moves once, by the hash of id and text, to meet the
beginning of the next text, which moves too, so neither ranges nor repeated ids make large tasks.

Edge cases: null is the empty text, with no leaf; the order is doc_id, nulls first, and of repeated doc_ids by SHA-256 of
the text; of rows equal in both, all but one are followed by their own text; very long texts are read whole; columns beside
doc_id and text, whatever their names, aren't read.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ._common import same, shelve, whole

LEAVES = r"[^\n]{12,94}?(?:[.,;!?]\x20|[aeio]\x20(?=[n-z])|\n|\z)|[^\n]{1,95}\n?|\n"
#: Runs of at most 64 hashes of 64 hexadecimal digits, each with what stands beside it, up to one whose last digit is 0 or 8.
RUNS = "(?:[0-9a-f]{64}=[0-9a-f]* ){0,63}?[0-9a-f]{63}[08]=[0-9a-f]* |(?:[0-9a-f]{64}=[0-9a-f]* ){1,64}"

#: Characters of text that a task of the joins may have.
TASK_CHARS = 128 << 20


def _node(level: int, content: Column) -> Column:
    """Hash of a node; levels are told apart."""
    return F.sha2(F.concat(F.lit(str(level)), content), 256)


def leaves(text: Column) -> Column:
    """Leaf hashes in order: array<string>."""
    return F.transform(F.regexp_extract_all(text, F.lit(LEAVES), F.lit(0)), lambda x: _node(0, x))


def marks(hashes: Column) -> Column:
    """The first 8 digits of each leaf hash, in one string."""
    return F.array_join(F.transform(hashes, lambda h: F.substring(h, 1, 8)), "")


def _runs(entries: Column) -> Column:
    """Entries "hash=beside " in runs: array<string>."""
    return F.when(F.size(entries) > 0, F.regexp_extract_all(F.array_join(entries, ""), F.lit(RUNS), F.lit(0))).otherwise(F.array().cast("array<string>"))


def sections(hashes: Column) -> Column:
    """"hash=marks of its leaves " for each section."""
    runs = _runs(F.transform(hashes, lambda h: F.concat(h, F.lit("= "))))
    return F.transform(runs, lambda r: F.concat(_node(1, r), F.lit("="), F.regexp_replace(r, "([0-9a-f]{8})[0-9a-f]{56}= ", "$1"), F.lit(" ")))


def chapters(found: Column) -> Column:
    """hash and shown: the chapter with its sections."""
    def chapter(run: Column) -> Column:
        hashed = _node(2, F.regexp_replace(run, "=[0-9a-f]* ", ""))
        shown = F.regexp_replace(run, "([0-9a-f]{8})[0-9a-f]{56}(=[0-9a-f]*) ", "$1$2.")
        return F.struct(hashed.alias("hash"), shown.alias("shown"))

    return F.transform(_runs(found), chapter)


def _shown(found: Column) -> Column:
    """The fingerprint of chapters."""
    root = _node(3, F.array_join(F.transform(found, lambda c: c["hash"]), ""))
    return F.concat(root, F.lit("/"), F.array_join(F.transform(found, lambda c: F.concat(F.substring(c["hash"], 1, 8), F.lit(":"), c["shown"])), ""))


def fingerprint(hashes: Column) -> Column:
    return _shown(chapters(sections(hashes)))


def marks_of(shown: Column) -> Column:
    """The leaf digits of a fingerprint, as marks() gives them."""
    return F.regexp_replace(F.substring_index(shown, "/", -1), r"[0-9a-f]{8}[:=]|\.", "")


def alike(a: Column, b: Column) -> Column:
    """Likeness of two strings of leaf digits."""
    each = lambda m: F.array_distinct(F.regexp_extract_all(m, F.lit("[0-9a-f]{8}"), F.lit(0)))
    x, y = each(a), each(b)
    return F.when((a == "") & (b == ""), 1.0).otherwise(2.0 * F.size(F.array_intersect(x, y)) / (F.size(x) + F.size(y)))


def likeness(a: Column, b: Column) -> Column:
    """Of two fingerprints."""
    return alike(marks_of(a), marks_of(b))


def changed_sections(a: Column, b: Column) -> Column:
    """Numbers (from 0) of the sections of fingerprint a that fingerprint b doesn't have: where to look for edits."""
    section = lambda f: F.regexp_extract_all(F.substring_index(f, "/", -1), F.lit("[0-9a-f]{8}=[0-9a-f]*"), F.lit(0))
    theirs = section(b)
    marked = F.transform(section(a), lambda x, i: F.when(~F.array_contains(theirs, x), i))
    return F.filter(marked, lambda i: i.isNotNull())


def in_order(docs: DataFrame) -> DataFrame:
    """One row for each different (doc_id, sha): copies, n_chars, and next_id, next_sha of the one that follows, the first
    one after the last. Only ids, hashes and lengths move."""
    text = whole()
    found = docs.select("doc_id", F.unhex(F.sha2(text, 256)).alias("sha"), F.length(text).alias("n_chars"))
    found = found.groupBy("doc_id", "sha").agg(F.first("n_chars").alias("n_chars"), F.count(F.lit(1)).alias("copies"))
    ranged = found.repartitionByRange(F.col("doc_id").asc_nulls_first(), "sha").withColumn("block", F.spark_partition_id())
    ranged = shelve(ranged, "merkle-order")
    place = F.struct(F.col("doc_id").isNotNull().alias("known"), F.col("doc_id").alias("id"), F.col("sha").alias("sha"))
    # a row for each range of the order
    firsts = ranged.groupBy("block").agg(F.min(place).alias("first"))
    ring = Window.orderBy("block")
    after = F.coalesce(F.lead("first").over(ring), F.first("first").over(ring.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)))
    firsts = firsts.select(F.col("block"), after.alias("beyond"))
    inside = F.lead(place).over(Window.partitionBy("block").orderBy(F.col("doc_id").asc_nulls_first(), "sha"))
    linked = ranged.withColumn("inside", inside).join(firsts, "block").withColumn("next", F.coalesce("inside", "beyond"))
    return shelve(linked.select("doc_id", "sha", "n_chars", "copies", F.col("next.id").alias("next_id"), F.col("next.sha").alias("next_sha")), "merkle-next")


def with_next(docs: DataFrame) -> DataFrame:
    """doc_id, text, head (the beginning of the next text, up to a quarter of this one's length), next_marks (its leaf digits)."""
    order = in_order(docs)
    texts = docs.select("doc_id", F.unhex(F.sha2(whole(), 256)).alias("sha"), whole().alias("text"))
    # tasks of bounded size, where the session's number of partitions would make larger ones
    spark, chars = docs.sparkSession, order.agg(F.sum(F.col("n_chars") * F.col("copies"))).first()[0] or 0
    if chars > TASK_CHARS * int(spark.conf.get("spark.sql.shuffle.partitions")):
        texts = texts.repartition(math.ceil(chars / TASK_CHARS), "doc_id", "sha")
    quarter = F.floor(F.col("n_chars") / 4).cast("int")
    wanted = order.select(F.col("doc_id").alias("_id"), F.col("sha").alias("_sha"), quarter.alias("_n"), "next_id", "next_sha")
    heads = texts.join(wanted, same(F.col("doc_id"), F.col("next_id")) & (F.col("sha") == F.col("next_sha")))
    heads = heads.select("_id", "_sha", F.expr("left(text, _n)").alias("head"), marks(leaves(F.col("text"))).alias("next_marks"))
    mine = same(F.col("doc_id"), F.col("_id")) & (F.col("sha") == F.col("_sha"))
    columns = ["doc_id", "text", "head", "next_marks"]
    repeated = order.filter("copies > 1").select(F.col("doc_id").alias("_r"), F.col("sha").alias("_s"), F.col("copies").cast("int").alias("copies"))
    if repeated.isEmpty():
        return texts.join(heads, mine).select(columns)
    repeated = shelve(repeated, "merkle-repeated")
    heads = heads.dropDuplicates(["_id", "_sha"])
    is_repeated = same(F.col("doc_id"), F.col("_r")) & (F.col("sha") == F.col("_s"))
    single = texts.join(repeated, is_repeated, "left_anti").join(heads, mine).select(columns)
    first = texts.join(repeated, is_repeated).dropDuplicates(["doc_id", "sha"]).select("doc_id", "sha", "text", "copies")
    last = first.join(heads, mine).select(columns)
    own = first.withColumn("again", F.explode(F.array_repeat(F.lit(0), F.col("copies") - 1)))
    own = own.select("doc_id", "text", F.expr("left(text, int(length(text) / 4))").alias("head"), marks(leaves(F.col("text"))).alias("next_marks"))
    return single.unionByName(last).unionByName(own)


def edited_pairs(docs: DataFrame) -> DataFrame:
    """Every document's fingerprint beside that of its edited text and that of the next document."""
    paired = with_next(docs).withColumn("n_chars", F.length("text").cast("long"))
    paired = paired.withColumn("edited", F.concat(F.expr("left(text, int(n_chars - floor(n_chars / 4)))"), F.col("head")))
    paired = paired.select("doc_id", "n_chars", F.sha2("edited", 256).alias("edited_sha256"), leaves(F.col("text")).alias("a"), leaves(F.col("edited")).alias("b"), "next_marks")
    # a step at a time, so that no step is computed twice
    paired = paired.withColumns({"sa": sections(F.col("a")), "sb": sections(F.col("b")), "ma": marks(F.col("a")), "mb": marks(F.col("b"))})
    paired = paired.withColumns({"ca": chapters(F.col("sa")), "cb": chapters(F.col("sb"))})
    ma, mb = F.col("ma"), F.col("mb")
    return paired.select("doc_id", "n_chars", "edited_sha256", _shown(F.col("ca")).alias("fingerprint"), _shown(F.col("cb")).alias("edited_fingerprint"), alike(ma, mb).alias("near_edited"), alike(ma, F.col("next_marks")).alias("near_next"))
