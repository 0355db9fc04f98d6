"""Streaming matrices: windows become attributes, touched objects are mined again."""

from __future__ import annotations

import time
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .. import store
from ..matrix import CellMatrix
from ..params import MineParams
from ..sources.io import load_stream


def drained(frame: DataFrame, name: str, mode: str = "append", keys: list[str] | None = None) -> DataFrame:
    """Run a stream over all that is there and return what it wrote.

    Every batch is a folder of its own, overwritten if the batch runs again.  With mode ``complete`` the last batch has
    everything; with ``update`` the last row of each of ``keys`` counts.
    """
    spark = frame.sparkSession
    at = f"{store.shared_root(spark)}/stream-{name}-{uuid.uuid4().hex}"
    if mode == "append":
        q = frame.writeStream.format("parquet").option("path", f"{at}/out").option("checkpointLocation", f"{at}/state").outputMode("append").trigger(availableNow=True).start()
        q.awaitTermination()
        return spark.read.schema(frame.schema).parquet(f"{at}/out")
    last = []

    def keep(batch, epoch):
        batch.write.mode("overwrite").parquet(f"{at}/out/epoch={epoch}")
        last.append(epoch)

    q = frame.writeStream.foreachBatch(keep).option("checkpointLocation", f"{at}/state").outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination()
    if not last:
        return spark.createDataFrame([], frame.schema)
    rows = spark.read.schema(T.StructType([*frame.schema.fields, T.StructField("epoch", T.LongType())])).parquet(f"{at}/out")
    if mode == "complete":
        return rows.where(F.col("epoch") == last[-1]).drop("epoch")
    rest = [c for c in frame.columns if c not in keys]
    return rows.groupBy(*keys).agg(F.max_by(F.struct(*rest), "epoch").alias("r")).select(*keys, *[F.col(f"r.{c}").alias(c) for c in rest]).select(*frame.columns)


def tumbling(events: DataFrame, width: str = "1 hour", late: str = "1 hour") -> DataFrame:
    """``(obj, start, v)``: cents per user and window."""
    w = events.withWatermark("ts", late).groupBy(F.col("user_id").alias("obj"), F.window("ts", width).alias("w"))
    return w.agg(F.sum(F.round(F.col("value") * 100).cast("long")).alias("v")).select("obj", F.col("w.start").alias("start"), "v")


def sliding(events: DataFrame, width: str = "2 hours", step: str = "1 hour", late: str = "1 hour") -> DataFrame:
    w = events.withWatermark("ts", late).groupBy("event_type", F.window("ts", width, step).alias("w"))
    return w.agg(F.count("*").alias("n")).select("event_type", F.col("w.start").alias("start"), "n")


def session(events: DataFrame, gap: str = "1 hour", late: str = "1 hour") -> DataFrame:
    w = events.withWatermark("ts", late).groupBy("user_id", F.session_window("ts", gap).alias("w"))
    return w.agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("start"), "n")


def unique(events: DataFrame, late: str = "1 hour") -> DataFrame:
    """Events once each within the watermark."""
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def cell_means(events: DataFrame) -> DataFrame:
    """``(obj, event_type, n, total)`` kept in state and updated by each batch."""
    import pandas as pd
    from pyspark.sql.streaming.state import GroupStateTimeout

    def add(key, frames, state):
        n, total = state.get if state.exists else (0, 0)
        for f in frames:
            n, total = n + len(f), total + int(f["w"].sum())
        state.update((n, total))
        yield pd.DataFrame({"obj": [key[0]], "event_type": [key[1]], "n": [n], "total": [total]})

    rows = events.select(F.col("user_id").alias("obj"), "event_type", F.round(F.col("value") * 100).cast("long").alias("w"))
    return rows.groupBy("obj", "event_type").applyInPandasWithState(add, "obj long, event_type string, n long, total long", "n long, total long", "update", GroupStateTimeout.NoTimeout)


def follow_ups(events: DataFrame, first: str, then: str, within: str = "1 hour") -> DataFrame:
    """``(user_id, first_id, then_id)``: stream-stream join of two event types of a user within an interval."""
    a = events.where(F.col("event_type") == first).select(F.col("user_id").alias("u"), F.col("event_id").alias("first_id"), F.col("ts").alias("t1")).withWatermark("t1", "1 hour")
    b = events.where(F.col("event_type") == then).select("user_id", F.col("event_id").alias("then_id"), F.col("ts").alias("t2")).withWatermark("t2", "1 hour")
    return a.join(b, (F.col("u") == F.col("user_id")) & (F.col("t2") >= F.col("t1")) & (F.col("t2") <= F.col("t1") + F.expr(f"INTERVAL {within}"))).select("user_id", "first_id", "then_id")


def named(events: DataFrame, people: DataFrame) -> DataFrame:
    """``(event_id, user_id, nation)``: stream-static join with the customers table."""
    return events.join(people, F.col("user_id") == F.col("c_custkey")).select("event_id", "user_id", F.col("c_nationkey").alias("nation"))


def arrivals(events: DataFrame, parts: int, name: str = "arrivals") -> str:
    """A folder of one file per part, written one after the other: part k holds the events whose id leaves k."""
    at = f"{store.shared_root(events.sparkSession)}/{name}-{uuid.uuid4().hex}"
    for k in range(parts):
        events.where(F.pmod("event_id", F.lit(parts)) == k).coalesce(1).write.mode("append").parquet(at)
        time.sleep(0.05)  # files are read by age, in milliseconds
    return at


def remined(events: DataFrame, params: MineParams, types: list[str]) -> "Remined":
    """Drain a stream of events into :class:`Remined` by foreachBatch: users by event type, values in cents added up."""
    spark = events.sparkSession
    rows = events.select(F.col("user_id").alias("obj"), (F.array_position(F.array(*[F.lit(t) for t in types]), F.col("event_type")) - 1).cast("int").alias("attr"), F.round(F.col("value") * 100).cast("long").alias("v"))
    out = Remined(spark, params)
    state = f"{store.shared_root(spark)}/stream-remined-{uuid.uuid4().hex}"
    rows.where("attr >= 0").writeStream.foreachBatch(out.update).option("checkpointLocation", state).trigger(availableNow=True).start().awaitTermination()
    return out


class Remined:
    """Blocks kept up to date: each batch adds to the cells, recomputes the runs of the objects it touched against all, and mines."""

    def __init__(self, spark: SparkSession, params: MineParams):
        self.spark, self.params = spark, params
        self.cells: DataFrame | None = None
        self.runs: DataFrame | None = None
        self.blocks: DataFrame | None = None
        self.epoch = -1

    def update(self, batch: DataFrame, epoch: int | None = None) -> None:
        """``batch(obj, attr, v)`` adds to the sums of its cells; a batch that comes again is left out."""
        epoch = self.epoch + 1 if epoch is None else epoch
        if epoch <= self.epoch:
            return
        self.epoch = epoch
        from ..mine import report
        from ..operators import anchor, lattice, prune, runs

        fresh = batch.groupBy("obj", "attr").agg(F.sum("v").alias("v")) if self.cells is None else (
            self.cells.unionByName(batch.select("obj", "attr", "v")).groupBy("obj", "attr").agg(F.sum("v").alias("v")))
        self.cells = store.cut(fresh, "stream-cells")
        matrix = CellMatrix(self.cells)
        touched = batch.select("obj").distinct()
        if self.runs is None:
            found = runs.attr_runs(matrix, self.params)
        else:
            still = self.runs.join(touched.withColumnRenamed("obj", "x"), "x", "left_anti").join(touched.withColumnRenamed("obj", "y"), "y", "left_anti")
            found = still.unionByName(runs.attr_runs_touching(matrix, self.params, touched))
        self.runs = store.cut(found, "stream-runs")
        members = runs.run_members(matrix, self.params)
        kept, _, _ = prune.prune(self.runs, members, self.params)
        blocks = lattice.drop_covered(anchor.by_anchor(kept, matrix, self.params), self.params.maximal)
        self.blocks = store.cut(report(blocks, matrix), "stream-blocks")


def events(spark: SparkSession, sf_dir: str, **how) -> DataFrame:
    return load_stream(spark, sf_dir, **how)
