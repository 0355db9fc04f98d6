"""Written tables in the folder all executors share."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_root(spark: SparkSession) -> str:
    """spark.checkpoint.dir.  Where it is unset, local mode gets a folder of our own (tests); a cluster gets an error."""
    root = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not root:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        root = tempfile.mkdtemp(prefix="coherence-")
        atexit.register(shutil.rmtree, root, ignore_errors=True)
        spark.sparkContext.setCheckpointDir(root)
    return root.rstrip("/")


def cut(df: DataFrame, name: str) -> DataFrame:
    """Cut lineage: write to the shared folder and read again."""
    path = f"{shared_root(df.sparkSession)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def drop(df: DataFrame) -> None:
    """Delete the files of a table made by :func:`cut` that nothing reads any more."""
    spark = df.sparkSession
    root = shared_root(spark).removeprefix("file://").removeprefix("file:")
    for folder in {f.rsplit("/", 1)[0] for f in df.inputFiles()}:
        if root in folder:
            path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(folder)
            path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


def write_runs(df: DataFrame, table: str, keys: list[str], buckets: int = 64) -> DataFrame:
    """Run store: a table in the shared folder, bucketed and sorted by its pair key, so later joins on it need no shuffle."""
    at = f"{shared_root(df.sparkSession)}/{table}-{uuid.uuid4().hex}"
    df.write.mode("overwrite").bucketBy(buckets, *keys).sortBy(*keys).format("parquet").option("path", at).saveAsTable(table)
    return df.sparkSession.table(table)


def write_blocks(blocks: DataFrame, path: str) -> None:
    """Block sink, partitioned by number of attributes."""
    blocks.write.mode("overwrite").partitionBy("n_attrs").parquet(path)


def export_blocks(blocks: DataFrame, path: str) -> None:
    """Block sink as JSON lines."""
    blocks.write.mode("overwrite").json(path)
