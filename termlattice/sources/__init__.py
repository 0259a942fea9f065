"""Where documents come from, and the two index layouts for many queries on one large collection."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import corpus

BUCKETS = 256


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_docs(spark: SparkSession, path: str, format: str = "parquet", id_col: str = "doc_id", text_col: str = "text", schema: str | None = None) -> DataFrame:
    """(doc_id, text) from Parquet, ORC, CSV, JSON lines, or text files (one document each; the id is a hash of the path)."""
    if format == "text":
        files = spark.read.text(path, wholetext=True)
        return files.select(F.xxhash64("_metadata.file_path").alias("doc_id"), F.col("value").alias("text"))
    reader = spark.read.schema(schema or f"{id_col} bigint, {text_col} string")
    options = {"csv": {"header": True, "multiLine": True, "escape": '"'}, "json": {}, "orc": {}, "parquet": {}}[format]
    return reader.options(**options).format(format).load(path).select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"))


def strip_html(html: Column) -> Column:
    """Text of a page: scripts, styles, comments and tags go, the common entities become characters."""
    bare = F.regexp_replace(html, r"(?is)<script\b.*?</script\s*>|<style\b.*?</style\s*>|<!--.*?-->", " ")
    bare = F.regexp_replace(bare, r"(?s)<[^>]*>", " ")
    for name, sign in (("&nbsp;", " "), ("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&#39;", "'"), ("&amp;", "&")):
        bare = F.replace(bare, F.lit(name), F.lit(sign))
    return F.trim(F.regexp_replace(bare, r"\s+", " "))


def baskets(df: DataFrame, doc: str, term: str) -> DataFrame:
    """A table as a collection: the frequency of each value of term in each doc."""
    return df.groupBy(F.col(doc).cast("long").alias("doc_id"), F.col(term).alias("term")).agg(F.count(F.lit(1)).alias("f"))


def turns(conversations: DataFrame) -> DataFrame:
    """One document for each turn."""
    return conversations.select((F.col("conv_id") * 1000 + F.col("turn")).alias("doc_id"), "text")


def threads(conversations: DataFrame) -> DataFrame:
    """One document for each conversation, its turns in order."""
    ordered = F.sort_array(F.collect_list(F.struct("turn", "text")))
    return conversations.groupBy(F.col("conv_id").alias("doc_id")).agg(F.array_join(F.transform(ordered, lambda x: x["text"]), "\n").alias("text"))


COLLECTIONS = ("documents", "turns", "baskets", "customer_baskets", "long_docs", "pages", "benchmark")


def collection(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """Term frequencies of one of the stand-in collections."""
    if name == "baskets":
        return baskets(load(spark, sf_dir, "lineitem").join(load(spark, sf_dir, "part"), F.col("l_partkey") == F.col("p_partkey")), "l_orderkey", "p_name")
    if name == "customer_baskets":
        lines = load(spark, sf_dir, "orders").join(load(spark, sf_dir, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey"))
        return baskets(lines.join(load(spark, sf_dir, "part"), F.col("l_partkey") == F.col("p_partkey")), "o_custkey", "p_name")
    docs = {
        "documents": lambda: load(spark, sf_dir, "documents"),
        "long_docs": lambda: load(spark, sf_dir, "documents").filter("n_chars >= 8000"),
        "turns": lambda: turns(load(spark, sf_dir, "conversations")),
        "pages": lambda: load(spark, sf_dir, "pages").select(F.col("page_id").alias("doc_id"), strip_html(F.col("html")).alias("text")),
        "benchmark": lambda: load(spark, sf_dir, "benchmark").select(F.col("item_id").alias("doc_id"), "text"),
    }[name]()
    return corpus.term_freq(docs)


def write_index(docs: DataFrame, path: str, buckets: int = BUCKETS, positions: bool = True) -> None:
    """The collection once, for many queries: frequencies by term bucket and sorted by term (a query reads the buckets of its
    terms and skips the rest by statistics), frequencies by document bucket (the best documents are read by their buckets),
    postings by document bucket, and one row with the number of documents."""
    tf = corpus.term_freq_in_place(docs)
    term_bucket, doc_bucket = F.pmod(F.xxhash64("term"), F.lit(buckets)).cast("int"), F.pmod(F.xxhash64("doc_id"), F.lit(buckets)).cast("int")
    by_term = tf.withColumn("term_bucket", term_bucket).repartition(buckets, "term_bucket", F.pmod(F.xxhash64("doc_id"), F.lit(8))).sortWithinPartitions("term_bucket", "term")
    by_term.write.partitionBy("term_bucket").option("parquet.bloom.filter.enabled#term", "true").parquet(f"{path}/tf_by_term")
    by_doc = tf.withColumn("doc_bucket", doc_bucket).repartition(buckets, "doc_bucket").sortWithinPartitions("doc_bucket", "doc_id")
    by_doc.write.partitionBy("doc_bucket").parquet(f"{path}/tf_by_doc")
    if positions:
        posts = corpus.build_postings(docs).withColumn("doc_bucket", doc_bucket).repartition(buckets, "doc_bucket").sortWithinPartitions("doc_bucket", "doc_id")
        posts.write.partitionBy("doc_bucket").parquet(f"{path}/postings_by_doc")
    docs.agg(F.count(F.lit(1)).alias("n_docs"), F.lit(buckets).alias("buckets")).write.parquet(f"{path}/meta")


def write(df: DataFrame, path: str, format: str = "parquet", by: str | None = None) -> None:
    """A result as Parquet, ORC, JSON or CSV (arrays joined by ", " there), partitioned by a column if asked; noop runs it only."""
    if format == "noop":
        df.write.format("noop").mode("overwrite").save()
        return
    if format == "csv":
        df = df.select(*[F.array_join(c, ", ").alias(c) if t.startswith("array") else F.col(c) for c, t in df.dtypes])
    writer = df.write.partitionBy(by) if by else df.write
    writer.options(**({"header": True, "escape": '"'} if format == "csv" else {})).format(format).save(path)


def save_table(df: DataFrame, name: str, buckets: int, by: str) -> None:
    """A bucketed and sorted table: later joins and groupings on by need no shuffle."""
    df.write.bucketBy(buckets, by).sortBy(by).mode("overwrite").saveAsTable(name)


class Index:
    """An opened index; terms and documents given as literals prune partitions and reach the Parquet scan as filters."""

    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path = spark, path
        meta = spark.read.parquet(f"{path}/meta").first()
        self.n_docs, self.buckets = meta["n_docs"], meta["buckets"]

    def _buckets(self, values: list, kind: str) -> list[int]:
        rows = self.spark.createDataFrame([(v,) for v in values], f"x {kind}")
        return [r[0] for r in rows.select(F.pmod(F.xxhash64("x"), F.lit(self.buckets)).cast("int")).distinct().collect()]

    def of_terms(self, terms: list[str]) -> DataFrame:
        rows = self.spark.read.parquet(f"{self.path}/tf_by_term")
        return rows.filter(F.col("term_bucket").isin(self._buckets(terms, "string")) & F.col("term").isin(terms)).select("doc_id", "term", "f")

    def of_docs(self, ids: list[int], positions: bool = False) -> DataFrame:
        rows = self.spark.read.parquet(f"{self.path}/{'postings_by_doc' if positions else 'tf_by_doc'}")
        return rows.filter(F.col("doc_bucket").isin(self._buckets(ids, "bigint")) & F.col("doc_id").isin(ids)).drop("doc_bucket")
