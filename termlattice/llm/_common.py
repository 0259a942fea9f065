"""Helpers the operators share: reading tables, words, and intermediate tables in the shared folder."""

from __future__ import annotations

import atexit
import re
import shutil
import tempfile
import uuid
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Fixed value: a word is a maximal run of anything but ASCII white space.
WORD = r"[^\x20\x09-\x0D]+"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_folder(spark: SparkSession) -> str:
    """The checkpoint folder of the session. Only where none is configured (tests), a temporary one is set."""
    sc = spark.sparkContext
    found = sc.getCheckpointDir()
    if not found:
        configured = spark.conf.get("spark.checkpoint.dir", None)
        if not configured:
            if not re.match(r"local(\[|$)", sc.master):
                raise ValueError("spark.checkpoint.dir must name a folder that the driver and all executors share")
            configured = tempfile.mkdtemp(prefix="termlattice-")
            atexit.register(shutil.rmtree, configured, ignore_errors=True)
        sc.setCheckpointDir(configured)
        found = sc.getCheckpointDir()
    return found


def shelve(df: DataFrame, tag: str, compression: str = "zstd") -> DataFrame:
    """Write df to the shared folder and read it back: cuts lineage, survives lost executors, is read many times.

    The table stays until discard() or until the folder is emptied, since the caller's lazy result may still read it."""
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/shelf-{tag}-{uuid.uuid4().hex}"
    df.write.option("compression", compression).parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out.__dict__["_shelf"] = path
    return out


def discard(*frames: DataFrame) -> None:
    """Remove shelved tables that nothing reads any more: what was made from them has been shelved in turn."""
    for frame in frames:
        found = frame.__dict__.pop("_shelf", None)
        if found:
            spark = frame.sparkSession
            path = spark._jvm.org.apache.hadoop.fs.Path(found)
            path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


def slices(batches: Iterator[pa.RecordBatch], rows: int = 1024) -> Iterator[pa.RecordBatch]:
    """The same rows in smaller batches, where what a batch makes is much larger than itself."""
    for batch in batches:
        for start in range(0, batch.num_rows, rows):
            yield batch.slice(start, rows)


def lower_ascii(col: Column) -> Column:
    return F.translate(col, UPPER, LOWER)


def whole(col: str = "text") -> Column:
    """The text, empty for null."""
    return F.coalesce(F.col(col), F.lit(""))


def same(a: Column, b: Column) -> Column:
    return a.eqNullSafe(b)
