"""Cell matrices in long and wide form."""

from __future__ import annotations

from dataclasses import dataclass, replace
from functools import cached_property

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

CELLS = T.StructType([T.StructField("obj", T.LongType(), False), T.StructField("attr", T.IntegerType(), False), T.StructField("v", T.LongType(), False)])
LIMIT = 1 << 61


def ticks(value: Column, scale: int = 1) -> Column:
    """A number as integer ticks, rounded down; NaN is missing."""
    x = value * F.lit(scale)
    return F.when(~F.isnan(x.cast("double")), F.floor(x)).cast("long")


@dataclass(frozen=True)
class CellMatrix:
    """``cells(obj, attr, v)``: a missing cell is an absent row; (obj, attr) is unique."""

    cells: DataFrame
    scale: int = 1

    @staticmethod
    def of(df: DataFrame, obj: str = "obj", attr: str = "attr", value: str = "v", scale: int = 1) -> "CellMatrix":
        cells = df.select(F.col(obj).cast("long").alias("obj"), F.col(attr).cast("int").alias("attr"), F.col(value).cast("long").alias("v"))
        return CellMatrix(cells.where("obj is not null and attr is not null and v is not null"), scale)

    @staticmethod
    def from_rows(spark, rows, scale: int = 1) -> "CellMatrix":
        """From a literal list of rows; None is a missing cell."""
        flat = [(i, j, int(v)) for i, row in enumerate(rows) for j, v in enumerate(row) if v is not None]
        return CellMatrix(spark.createDataFrame(flat, CELLS), scale)

    def checked(self) -> "CellMatrix":
        """Raise on duplicate cells and on values too large for exact differences."""
        low, high = self.cells.agg(F.min("v"), F.max("v")).first()
        if low is not None and max(abs(low), abs(high)) >= LIMIT:
            raise ValueError("values exceed 2**61 ticks; use a smaller scale")
        if not self.cells.groupBy("obj", "attr").count().where("count > 1").isEmpty():
            raise ValueError("duplicate cells")
        return self

    def transpose(self) -> "CellMatrix":
        return replace(self, cells=self.cells.select(F.col("attr").cast("long").alias("obj"), F.col("obj").cast("int").alias("attr"), "v"))

    @cached_property
    def shape(self) -> tuple[int, int, int]:
        """Objects, attributes (largest ordinal plus one) and cells."""
        n, m, c = self.cells.agg(F.countDistinct("obj"), F.max("attr"), F.count("*")).first()
        return n, 0 if m is None else m + 1, c

    def wide(self, width: int | None = None) -> DataFrame:
        """``wide(obj, vals)``: one array a row, null where a cell is missing."""
        width = self.shape[1] if width is None else width
        found = self.cells.groupBy("obj").agg(F.map_from_entries(F.collect_list(F.struct("attr", "v"))).alias("m"))
        return found.select("obj", F.transform(F.sequence(F.lit(0), F.lit(max(0, width - 1))), lambda i: F.col("m")[i]).alias("vals"))

    def log(self, scale: int = 10_000, base: float | None = None) -> "CellMatrix":
        """Scaling patterns: shift patterns of the logarithm; cells of 0 or less are missing."""
        x = F.ln(F.when(F.col("v") > 0, F.col("v") / F.lit(self.scale)))
        if base is not None:
            import math

            x = x / F.lit(math.log(base))
        return CellMatrix(self.cells.select("obj", "attr", F.floor(x * scale).cast("long").alias("v")).where("v is not null"), scale)

    def log_ratio(self, other: "CellMatrix", scale: int = 10_000) -> "CellMatrix":
        """Logarithm of this matrix over another, cell by cell."""
        both = self.cells.join(other.cells.withColumnRenamed("v", "w"), ["obj", "attr"]).where("v > 0 and w > 0")
        x = F.ln((F.col("v") / F.lit(self.scale)) / (F.col("w") / F.lit(other.scale)))
        return CellMatrix(both.select("obj", "attr", F.floor(x * scale).cast("long").alias("v")), scale)

    def select(self, objs: DataFrame | None = None, attrs=None) -> "CellMatrix":
        cells = self.cells if objs is None else self.cells.join(objs, "obj", "left_semi")
        return replace(self, cells=cells if attrs is None else cells.where(F.col("attr").isin(list(attrs))))
