"""Planted-block generator, as a DataFrame and as a Python data source."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from ..matrix import CellMatrix

TOP = 501


def _hash(seed: int, *parts):
    return F.xxhash64(F.lit(seed), *parts)


def planted(spark: SparkSession, n: int, m: int, k: int, nr: int, nc: int, seed: int = 0, delta: int = 0, noise: int = 0, missing: float = 0.0, size_jitter: float = 0.0) -> tuple[CellMatrix, DataFrame]:
    """A uniform 0..500 matrix with k blocks of about nr x nc whose quad gaps are at most delta.

    Everything is a hash of (seed, ids), so neither partitions nor order matter.
    Blocks overwrite one another by id; ``planted`` says which stayed intact.
    """
    blocks = spark.range(k).select(F.col("id").alias("block_id"))
    jitter = lambda tag, base: (F.lit(base) * (1 + size_jitter * (F.pmod(_hash(seed, F.lit(tag), "block_id"), F.lit(2001)) / 1000 - 1))).cast("int")
    blocks = blocks.select("block_id", F.greatest(F.lit(2), jitter("rows", nr)).alias("nr"), F.greatest(F.lit(2), jitter("cols", nc)).alias("nc"))
    rank = lambda tag, col: F.expr("row_number() over (partition by block_id order by h)")
    objs = blocks.crossJoin(spark.range(n).select(F.col("id").alias("obj"))).withColumn("h", _hash(seed, F.lit("obj"), "block_id", "obj")).withColumn("k", rank("obj", "obj")).where("k <= nr")
    attrs = blocks.crossJoin(spark.range(m).select(F.col("id").cast("int").alias("attr"))).withColumn("h", _hash(seed, F.lit("attr"), "block_id", "attr")).withColumn("k", rank("attr", "attr")).where("k <= nc")
    off = lambda tag, col: F.pmod(_hash(seed, F.lit(tag), "block_id", col), F.lit(TOP // 2))
    o, a = objs.select("block_id", "obj", off("row", "obj").alias("ro")), attrs.select("block_id", "attr", off("col", "attr").alias("co"))
    wiggle = F.pmod(_hash(seed, F.lit("wiggle"), "block_id", "obj", "attr"), F.lit(delta // 4 + 1 if delta else 1))
    inside = o.join(a, "block_id").select("block_id", "obj", "attr", (F.col("ro") + F.col("co") + wiggle).alias("w"))
    top = inside.groupBy("obj", "attr").agg(F.max(F.struct("block_id", "w")).alias("b"))
    grid = spark.range(n).select(F.col("id").alias("obj")).crossJoin(spark.range(m).select(F.col("id").cast("int").alias("attr")))
    if missing:
        grid = grid.where(F.pmod(_hash(seed, F.lit("gone"), "obj", "attr"), F.lit(1_000_000)) >= int(missing * 1_000_000))
    shake = F.pmod(_hash(seed, F.lit("noise"), "obj", "attr"), F.lit(2 * noise + 1)) - noise if noise else F.lit(0)
    value = F.coalesce(F.col("b.w"), F.pmod(_hash(seed, "obj", "attr"), F.lit(TOP))) + shake
    cells = grid.join(top, ["obj", "attr"], "left").select("obj", "attr", value.cast("long").alias("v"))
    hurt = inside.join(top.select("obj", "attr", F.col("b.block_id").alias("owner")), ["obj", "attr"]).groupBy("block_id").agg((F.max(F.col("owner") - F.col("block_id")) == 0).alias("intact"))
    found = (
        objs.groupBy("block_id").agg(F.array_sort(F.collect_list("obj")).alias("objs"))
        .join(attrs.groupBy("block_id").agg(F.array_sort(F.collect_list("attr")).alias("attrs")), "block_id").join(hurt, "block_id")
        .select(F.col("block_id").cast("string").alias("block_id"), "objs", "attrs", "intact")
    )
    return CellMatrix(cells), found


class PlantedSource(DataSource):
    """``spark.read.format("planted")`` with options objects, attributes, seed: uniform cells without blocks."""

    @classmethod
    def name(cls):
        return "planted"

    def schema(self):
        return "obj long, attr int, v long"

    def reader(self, schema):
        return _Reader(self.options)


class _Reader(DataSourceReader):
    def __init__(self, options):
        self.n, self.m, self.seed = int(options.get("objects", 100)), int(options.get("attributes", 10)), int(options.get("seed", 0))

    def partitions(self):
        return [InputPartition((lo, min(self.n, lo + 1000))) for lo in range(0, self.n, 1000)]

    def read(self, partition):
        import numpy as np
        import pyarrow as pa

        lo, hi = partition.value
        obj = np.repeat(np.arange(lo, hi), self.m)
        attr = np.tile(np.arange(self.m), hi - lo)
        x = (obj.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) ^ (attr.astype(np.uint64) * np.uint64(0xBF58476D1CE4E5B9)) ^ np.uint64(self.seed)
        x = (x ^ (x >> np.uint64(31))) * np.uint64(0x94D049BB133111EB)
        v = ((x >> np.uint64(20)) % np.uint64(TOP)).astype(np.int64)
        yield pa.record_batch([pa.array(obj), pa.array(attr.astype(np.int32)), pa.array(v)], names=["obj", "attr", "v"])
