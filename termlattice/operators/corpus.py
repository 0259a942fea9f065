"""From documents to postings, term frequencies and their restrictions."""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: A token is a maximal run of letters of the lower-cased text.
TOKEN = r"(\p{L}+)"


def tokens(text: Column, tokenizer: str = "letters") -> Column:
    if tokenizer == "letters":
        return F.regexp_extract_all(F.lower(text), F.lit(TOKEN), F.lit(1))
    if tokenizer == "whitespace":
        return F.filter(F.split(F.lower(text), r"\s+"), lambda t: t != "")
    raise ValueError(f"unknown tokenizer {tokenizer}")


def _kept(df: DataFrame, min_len: int, stop_terms: Iterable[str] | None) -> DataFrame:
    if min_len > 1:
        df = df.filter(F.length("term") >= min_len)
    stops = list(stop_terms or ())
    return df.filter(~F.col("term").isin(stops)) if stops else df


def build_postings(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", tokenizer: str = "letters", min_len: int = 1, stop_terms: Iterable[str] | None = None) -> DataFrame:
    """(doc_id, term, pos), positions from 1 in the whole token list. No shuffle."""
    spread = docs.select(F.col(id_col).alias("doc_id"), F.posexplode(tokens(F.col(text_col), tokenizer)).alias("pos", "term"))
    return _kept(spread.select("doc_id", "term", (F.col("pos") + 1).alias("pos")), min_len, stop_terms)


def summarize(postings: DataFrame) -> DataFrame:
    """(doc_id, term, f). One shuffle, after partial counts that are complete wherever a document lies in one task."""
    return postings.groupBy("doc_id", "term").agg(F.count(F.lit(1)).alias("f"))


def term_freq(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", only: Iterable[str] | None = None, tokenizer: str = "letters") -> DataFrame:
    """Term frequencies straight from texts. only: just these terms, with texts that hold none skipped before they are tokenised."""
    if only is not None:
        only = list(only)
        hit = F.lit(False)
        for term in only:
            hit = hit | F.lower(text_col).contains(term)
        docs = docs.filter(hit)
    spread = docs.select(F.col(id_col).alias("doc_id"), F.explode(tokens(F.col(text_col), tokenizer)).alias("term"))
    if only is not None:
        spread = spread.filter(F.col("term").isin(only))
    return spread.groupBy("doc_id", "term").agg(F.count(F.lit(1)).alias("f"))


def term_freq_in_place(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The same without any shuffle, for ids that are unique: sorted tokens, where they change, and the gaps between."""
    ordered = F.sort_array(tokens(F.col(text_col)))
    rows = docs.select(F.col(id_col).alias("doc_id"), ordered.alias("t")).filter(F.size("t") > 0)
    firsts = F.filter(F.sequence(F.lit(1), F.size("t")), lambda i: (i == 1) | (F.element_at("t", i) != F.element_at("t", F.greatest(i - 1, F.lit(1)))))
    rows = rows.select("doc_id", "t", firsts.alias("at"))
    ends = F.concat(F.slice("at", F.lit(2), F.size("at")), F.array(F.size("t") + 1))
    runs = F.zip_with("at", ends, lambda a, b: F.struct(F.element_at("t", a).alias("term"), (b - a).cast("long").alias("f")))
    return rows.select("doc_id", F.inline(runs))


def vectors(tf: DataFrame) -> DataFrame:
    """(doc_id, vector MAP term -> f)."""
    return tf.groupBy("doc_id").agg(F.map_from_entries(F.collect_list(F.struct("term", "f"))).alias("vector"))


def term_sets(tf: DataFrame) -> DataFrame:
    """(doc_id, terms): sorted distinct terms, the transaction of a document."""
    return tf.groupBy("doc_id").agg(F.sort_array(F.collect_set("term")).alias("terms"))


def profile(tf: DataFrame, name: str, approximate: bool = False) -> DataFrame:
    """Documents, distinct terms, distinct terms per document, rows of the frequency table."""
    n = F.approx_count_distinct if approximate else F.countDistinct
    return tf.agg(n("doc_id").alias("n_docs"), n("term").alias("n_terms"), F.count(F.lit(1)).alias("tf_rows")).select(
        F.lit(name).alias("collection"), "n_docs", "n_terms", F.round(F.try_divide(F.col("tf_rows"), F.col("n_docs")), 6).alias("avg_terms"), "tf_rows"
    )


def restrict(frame: DataFrame, ranked: DataFrame | None = None, kw: DataFrame | None = None) -> DataFrame:
    """Rows of postings or frequencies of the chosen documents and terms. Both lists are parameters (d, k), not data; Spark
    broadcasts them while they are below its threshold and shuffles beyond."""
    if kw is not None:
        frame = frame.join(kw.select("term"), "term", "left_semi")
    if ranked is not None:
        frame = frame.join(ranked.select("doc_id"), "doc_id", "left_semi")
    return frame
