"""Shared-folder tables, size checks and broadcast of numpy models."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Largest table in bytes that may be collected and broadcast as a model or index.
BROADCAST_LIMIT = 256 << 20


def load(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def shared_root(spark: SparkSession) -> str:
    """The folder all executors share: spark.checkpoint.dir.  Where it is unset, local mode gets a folder of our own (tests); a cluster gets an error."""
    root = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not root:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        root = tempfile.mkdtemp(prefix="coherence-")
        atexit.register(shutil.rmtree, root, ignore_errors=True)
        spark.sparkContext.setCheckpointDir(root)
    return root


def free(df: DataFrame, name: str) -> str:
    """``name``, or a longer one that no column of ``df`` has."""
    taken = {c.lower() for c in df.columns}
    while name.lower() in taken:
        name = "_" + name
    return name


def shared_path(spark: SparkSession, name: str) -> str:
    return f"{shared_root(spark).rstrip('/')}/{name}-{uuid.uuid4().hex}"


def table(df: DataFrame, name: str) -> DataFrame:
    """Cut lineage: write ``df`` to the shared folder and read it again."""
    spark = df.sparkSession
    path = shared_path(spark, name)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def release(df: DataFrame) -> None:
    """Delete the files of a frame made by :func:`table`."""
    spark = df.sparkSession
    jvm = spark.sparkContext._jvm
    root = shared_root(spark).removeprefix("file://").removeprefix("file:")
    for file in {f.rsplit("/", 1)[0] for f in df.inputFiles()}:
        if root in file:
            path = jvm.org.apache.hadoop.fs.Path(file)
            path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


def lean(run):
    """A partition function that gives memory back when its partition is done: workers are reused by later stages, and idle ones count too."""

    def wrapped(batches):
        try:
            yield from run(batches)
        finally:
            import ctypes
            import gc

            import pyarrow as pa

            gc.collect()
            pa.default_memory_pool().release_unused()
            try:
                ctypes.CDLL("libc.so.6").malloc_trim(0)
            except (OSError, AttributeError):
                pass  # another C library

    return wrapped


def text_bytes(df: DataFrame, col: str) -> int:
    """Total bytes of a string column, for size checks before a collect."""
    return df.agg(F.coalesce(F.sum(F.octet_length(col)), F.lit(0))).first()[0]


#: Rows of narrow tables (ids, bitmaps) that a join may broadcast; beyond it both sides are shuffled.
BROADCAST_ROWS = 1_000_000


def small(df: DataFrame, limit: int = BROADCAST_ROWS) -> DataFrame:
    """``df`` marked for broadcast if it has at most ``limit`` rows; ``df`` must be cheap to count, such as a written table."""
    return F.broadcast(df) if df.count() <= limit else df


def trim_key(line):
    """A line without blanks, tabs and carriage returns at its ends."""
    return F.trim(line, F.lit(" \t\r"))
