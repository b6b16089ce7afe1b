"""SQL surface: scalar, aggregate and table functions of the geometry."""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.functions import arrow_udf, pandas_udf, udtf
from pyspark.sql.types import ArrayType, BooleanType, DoubleType, IntegerType, LongType, StructType

from ..plans.tiles import Tiles
from ..points import BOX
from . import kernel as K


@pandas_udf(BooleanType())
def meets_udf(a: pd.Series, b: pd.Series) -> pd.Series:
    """Whether two polygons (flat coordinates) share more than contact."""
    if not len(a):
        return pd.Series([], dtype=bool)
    return pd.Series(K.meets(*K.padded(list(a)), *K.padded(list(b)), 1e-6))


@arrow_udf(DoubleType())
def area_udf(poly: pa.Array) -> pa.Array:
    return pa.array(K.area(*K.padded([x or [] for x in poly.to_pylist()])))


@pandas_udf(ArrayType(DoubleType()))
def weighted_centroid(x: pd.Series, y: pd.Series, w: pd.Series) -> list:
    """Aggregate: weighted mean place."""
    total = w.sum()
    return [float((x * w).sum() / total), float((y * w).sum() / total)] if total else None


@pandas_udf(ArrayType(DoubleType()))
def bounds_union(x: pd.Series, y: pd.Series) -> list:
    """Aggregate: bounding box of places."""
    return [float(x.min()), float(y.min()), float(x.max()), float(y.max())]


@udtf(returnType=StructType().add("ix", IntegerType()).add("iy", IntegerType()).add("tile", LongType()))
class TileCover:
    """Tiles of a level that a box touches."""

    def eval(self, x0: float, y0: float, x1: float, y1: float, level: int):
        from ..plans.tiles import node_code

        n = 1 << level
        side = (BOX[2] - BOX[0]) / n
        lo, hi = (lambda v: max(0, min(n - 1, int(v // side)))), (lambda v: max(0, min(n - 1, int(v // side))))
        for ix in range(lo(x0), hi(x1) + 1):
            for iy in range(lo(y0), hi(y1) + 1):
                yield ix, iy, int(node_code(level, np.array(ix), np.array(iy)))


@udtf(returnType=StructType().add("tile", LongType()).add("n", LongType()).add("cx", DoubleType()).add("cy", DoubleType()))
class TileSummary:
    """Count and middle of the points of each partition of a table argument (PARTITION BY tile)."""

    def __init__(self):
        self.tile, self.n, self.sx, self.sy = None, 0, 0.0, 0.0

    def eval(self, row):
        self.tile = row["tile"]
        self.n += 1
        self.sx += row["x"]
        self.sy += row["y"]

    def terminate(self):
        if self.n:
            yield self.tile, self.n, self.sx / self.n, self.sy / self.n


def register(spark: SparkSession, sites: dict[str, DataFrame] | None = None) -> None:
    """Make the functions, and the given point sets as views, known to SQL."""
    spark.udf.register("territory_meets", meets_udf)
    spark.udf.register("territory_area", area_udf)
    spark.udf.register("weighted_centroid", weighted_centroid)
    spark.udf.register("bounds_union", bounds_union)
    spark.udtf.register("tile_cover", TileCover)
    spark.udtf.register("tile_summary", TileSummary)
    for name, df in (sites or {}).items():
        df.createOrReplaceTempView(name)


def whole_box() -> Tiles:
    return Tiles(BOX, np.empty(0, np.int64))
