"""Shared pieces of the training-data operators."""

from __future__ import annotations

import atexit
import ctypes
import gc
import tempfile
import uuid
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

_OWN_DIRS: list[str] = []


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A given table, read by Spark alone so that any store works."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share.

    The cluster names it in ``spark.checkpoint.dir``; only where that is unset
    (tests, notebooks on one machine) a temporary folder of our own is used.
    """
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    if not _OWN_DIRS:
        _OWN_DIRS.append(tempfile.mkdtemp(prefix="seqclean-"))
        spark.sparkContext.setCheckpointDir(f"file://{_OWN_DIRS[0]}")
    return f"file://{_OWN_DIRS[0]}"


#: Rows and bytes that go to a Python worker at a time; texts may be long, and two workers share an executor's memory.
BATCH_ROWS, BATCH_BYTES = 1_000, 16 << 20


def small_batches(spark: SparkSession) -> None:
    """Let Arrow batches hold BATCH_ROWS rows and BATCH_BYTES bytes at most (a longer row goes alone). Run-time settings; lower ones stay."""
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    now = int(spark.conf.get(name))
    if now <= 0 or now > BATCH_ROWS:
        spark.conf.set(name, str(BATCH_ROWS))
    name = "spark.sql.execution.arrow.maxBytesPerBatch"
    now = str(spark.conf.get(name))
    if not now.rstrip("bB").isdigit() or not 0 < int(now.rstrip("bB")) <= BATCH_BYTES:
        spark.conf.set(name, str(BATCH_BYTES))


_CACHES: dict[str, dict] = {}


def worker_cache(owner: str) -> dict:
    """What a module's functions keep in a Python worker from task to task. It goes when another module's task begins there."""
    return _CACHES.setdefault(owner, {})


def released(rows: Iterator, owner: str) -> Iterator:
    """The same batches. A worker lives on beside others: a task begins by dropping other modules' caches, and ends by giving unused memory back."""
    for name, cache in _CACHES.items():
        if name != owner:
            cache.clear()
    yield from rows
    gc.collect()
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except AttributeError:  # another C library
        pass


def map_arrow(df: DataFrame, function, schema) -> DataFrame:
    """``mapInArrow`` with small batches, whose workers release memory after each task."""
    small_batches(df.sparkSession)
    owner = function.__module__
    return df.mapInArrow(lambda batches: released(function(batches), owner), schema)


def stored(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` as a Parquet table in the shared folder and read it again.

    This cuts the lineage: a lost executor costs a re-read, not the whole job.
    The table goes when the driver ends.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/seqclean-{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    gone_at_end(spark, path)
    out = spark.read.schema(df.schema).parquet(path)
    out._stored_at = path
    return out


def discarded(df: DataFrame) -> None:
    """Remove a ``stored`` table that nothing refers to any more."""
    _removed(df.sparkSession, df._stored_at)


def _removed(spark: SparkSession, path: str) -> None:
    where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


def shuffles_dropped(spark: SparkSession) -> None:
    """Let Spark delete the shuffle files of plans that nothing refers to any more; left alone, it does when the driver's heap fills."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


def gone_at_end(spark: SparkSession, path: str) -> None:
    """Remove a folder of ours when the driver ends."""

    def remove() -> None:
        try:
            _removed(spark, path)
        except Exception:  # the JVM may be gone before us; the folder is the cluster's to empty then
            pass

    atexit.register(remove)


def fresh_name(columns: list[str], name: str) -> str:
    """``name``, with as many underscores as make it unlike every column's, letter case aside."""
    taken = {c.lower() for c in columns}
    while name.lower() in taken:
        name += "_"
    return name


def in_crc_fold(id_col: str, modulus: int, remainder: int) -> Column:
    """crc32 of the id's decimal text, modulo ``modulus``, equals ``remainder``."""
    return F.coalesce(F.crc32(F.col(id_col).cast("string").cast("binary")) % modulus == remainder, F.lit(False))
