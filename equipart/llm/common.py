"""Reading the tables, and tables written for reuse in the folder that all executors share."""

from __future__ import annotations

import contextlib
import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Separators of words, as a regular expression class for Java.
SPACE = r"[\x20\x09-\x0D]+"
#: Bytes of a batch sent to a Python worker: texts are held some times over on its way.
BATCH_BYTES = "8m"


def read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The cluster's spark.checkpoint.dir; only where it is unset (as in tests) a folder of our own."""
    got = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if got:
        return got.rstrip("/")
    ours = getattr(shared_dir, "own", None)
    if ours is None:
        shared_dir.own = ours = tempfile.mkdtemp(prefix="equipart-shared-")
    return ours


@contextlib.contextmanager
def arrow_batches(spark: SparkSession, size: str = BATCH_BYTES):
    """Within, batches sent to Python hold at most so many bytes (a longer row is a batch of its own)."""
    name = "spark.sql.execution.arrow.maxBytesPerBatch"
    before = spark.conf.get(name, None)
    spark.conf.set(name, size)
    try:
        yield
    finally:
        spark.conf.unset(name) if before is None else spark.conf.set(name, before)


def keep_table(df: DataFrame, name: str) -> DataFrame:
    """Write `df` to the shared folder and read it back: cuts lineage, survives lost executors, has true sizes."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    with arrow_batches(spark):
        df.write.parquet(path)
    back = spark.read.schema(df.schema).parquet(path)
    back._kept_at = path
    return back


def drop_table(df: DataFrame) -> None:
    """Remove a table of `keep_table` that nothing reads any more."""
    path = getattr(df, "_kept_at", None)
    if path:
        jvm, sc = df.sparkSession._jvm, df.sparkSession.sparkContext
        at = jvm.org.apache.hadoop.fs.Path(path)
        at.getFileSystem(sc._jsc.hadoopConfiguration()).delete(at, True)


def small(df: DataFrame, rows: int) -> DataFrame:
    """`df` with a broadcast hint if its counted rows prove that it is small; else Spark shuffles it."""
    return F.broadcast(df) if df.limit(rows + 1).count() <= rows else df


def word_count(text: Column) -> Column:
    """Number of words ``[^\\x20\\x09-\\x0D]+``; 0 for null."""
    return F.coalesce(F.regexp_count(text, F.lit(r"[^\x20\x09-\x0D]+")), F.lit(0)).cast("long")
