"""Intermediate tables in the folder that driver and executors share."""

from __future__ import annotations

import atexit
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_OWN: list[str] = []


def shared_dir(spark: SparkSession) -> str:
    """The folder named by ``spark.checkpoint.dir``; a temporary one of our own only where that is unset, as on one machine."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    if not _OWN:
        _OWN.append(f"file://{tempfile.mkdtemp(prefix='seqclean-')}")
    return _OWN[0]


def stored(df: DataFrame, name: str) -> DataFrame:
    """``df`` written as Parquet and read again: its work is done once, and a lost executor costs a re-read. Removed when the driver ends."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/seqclean-{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    atexit.register(_removed, spark, path)
    return spark.read.schema(df.schema).parquet(path)


def _removed(spark: SparkSession, path: str) -> None:
    try:
        where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
        where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)
    except Exception:  # the JVM may be gone before us; the folder is the cluster's to empty then
        pass
