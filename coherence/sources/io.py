"""Scans and file streams."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def load(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def read_cells(spark: SparkSession, path: str, fmt: str) -> DataFrame:
    """Cells from CSV, JSON, ORC or Parquet under the declared schema."""
    from ..matrix import CELLS

    reader = spark.read.schema(CELLS).format(fmt)
    return reader.option("header", True).load(path) if fmt == "csv" else reader.load(path)


def load_stream(spark: SparkSession, path: str, glob: str = "events.parquet", time: str = "ts", files: int | None = None) -> DataFrame:
    """A file stream of a table, ``files`` of them a batch; its time column becomes a timestamp, as watermarks need one."""
    schema = spark.read.parquet(f"{path}/{glob}").schema
    reader = spark.readStream.schema(schema).option("pathGlobFilter", glob)
    rows = (reader if files is None else reader.option("maxFilesPerTrigger", files)).parquet(path)
    return rows.withColumn(time, F.col(time).cast("timestamp"))
