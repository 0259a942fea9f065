"""Small tables with every awkward case: nulls, empty and long texts, ties, repeats, extra columns."""

from pyspark.sql import types as T

SCHEMA = T.StructType(
    [T.StructField("doc_id", T.LongType()), T.StructField("text", T.StringType()), T.StructField("lang", T.StringType()), T.StructField("source", T.StringType()), T.StructField("n_chars", T.LongType())]
    + [T.StructField(c, T.StringType()) for c in ("size", "row", "key", "target", "id", "comp", "n")]
)
SF = "/root/testdata/sf0.001"


def frame(spark, rows):
    """rows: (doc_id, text[, lang[, source]]), with extra columns whose names operators also use inside."""
    full = [(r[0], r[1], r[2] if len(r) > 2 else None, r[3] if len(r) > 3 else None, None if r[1] is None else len(r[1]), *["x"] * 7) for r in rows]
    return spark.createDataFrame(full, SCHEMA)


LONG = " ".join(f"word{i % 977}x{i % 31}" for i in range(30000))
AWKWARD = [
    (1, None, "en", "a"),
    (2, "", "en", None),
    (3, " \t\n", None, "b"),
    (4, "one two", "fr", "a"),
    (5, "one two", "fr", "a"),
    (5, "one two", "fr", "a"),
    (None, "one two", None, "\U0001f600"),
    (7, LONG, "en", "a"),
    (8, LONG + " tail", "en", "a"),
    (9, "Ünï \U0001f600 çode", "de", ""),
]


def documents(spark, sf=SF):
    return spark.read.parquet(f"{sf}/documents.parquet")
