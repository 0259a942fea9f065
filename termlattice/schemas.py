"""Schemas of the derived frames, and how tables are opened."""

from __future__ import annotations

import atexit
import re
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T


def _schema(**fields: T.DataType) -> T.StructType:
    return T.StructType([T.StructField(k, v) for k, v in fields.items()])


_L, _I, _S, _D, _BIG = T.LongType(), T.IntegerType(), T.StringType(), T.DoubleType(), T.DecimalType(38, 0)

POSTINGS = _schema(doc_id=_L, term=_S, pos=_I)
TERM_FREQ = _schema(doc_id=_L, term=_S, f=_L)
RANKED = _schema(doc_id=_L, score=_D, rank=_I)
KEYWORDS = _schema(term=_S, importance=_D, rank=_I)
TOTALS = _schema(term=_S, s=_BIG)
PRODUCTS = _schema(term_a=_S, term_b=_S, q=_BIG)
RHO = _schema(term_a=_S, term_b=_S, rho=_D)
CELLS = _schema(combo=T.ArrayType(_S), level=_I, score=_D, n_docs=_L)
DRAWS = _schema(sample_id=_I, draw_id=_I, doc_id=_L)
RECOMMENDATIONS = _schema(rank=_I, combo=T.ArrayType(_S), combination=_S, score=_D)
PROFILE = _schema(collection=_S, n_docs=_L, n_terms=_L, avg_terms=_D, tf_rows=_L)

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def shared_folder(spark: SparkSession) -> str:
    """The folder of spark.checkpoint.dir; where none is set (tests), a temporary one."""
    sc = spark.sparkContext
    if not sc.getCheckpointDir():
        own = spark.conf.get("spark.checkpoint.dir", None)
        if not own:
            if not re.match(r"local(\[|$)", sc.master):
                raise ValueError("spark.checkpoint.dir must name a folder that the driver and all executors share")
            own = tempfile.mkdtemp(prefix="termlattice-")
            atexit.register(shutil.rmtree, own, ignore_errors=True)
        sc.setCheckpointDir(own)
    return sc.getCheckpointDir()


def settle(df: DataFrame, tag: str) -> DataFrame:
    """Write a frame that is read several times to the shared folder and read it back: lineage ends here."""
    path = f"{shared_folder(df.sparkSession)}/{tag}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)
