"""Reading and writing points and pairs: formats with declared schemas, a generated source, and text forms."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from ..points import BOX

SITES = "id long, x double, y double"


class _Range(InputPartition):
    def __init__(self, start: int, end: int):
        self.start, self.end = start, end


class _UniformReader(DataSourceReader):
    def __init__(self, options: dict):
        self.n, self.parts, self.seed = int(options.get("n", 1000)), int(options.get("partitions", 8)), int(options.get("seed", 0))

    def partitions(self) -> list[InputPartition]:
        step = -(-self.n // self.parts)
        return [_Range(k, min(self.n, k + step)) for k in range(0, self.n, max(1, step))]

    def read(self, partition: _Range) -> Iterator:
        import numpy as np
        import pyarrow as pa

        for at in range(partition.start, partition.end, 1 << 16):
            ids = np.arange(at, min(partition.end, at + (1 << 16)), dtype=np.uint64)
            xy = []
            for k in (1, 2):
                z = (ids + np.uint64((self.seed * 2 + k) * 0x9E3779B97F4A7C15 % (1 << 64))) * np.uint64(0xBF58476D1CE4E5B9)
                z = (z ^ (z >> np.uint64(31))) * np.uint64(0x94D049BB133111EB)
                xy.append((z ^ (z >> np.uint64(33))).astype(np.float64) / 2.0**64 * BOX[2])
            yield pa.RecordBatch.from_arrays([pa.array(ids.astype(np.int64)), pa.array(xy[0]), pa.array(xy[1])], names=["id", "x", "y"])


class UniformPoints(DataSource):
    """``spark.read.format("uniform_points").option("n", ...)``: any number of uniform points, made on the executors."""

    @classmethod
    def name(cls) -> str:
        return "uniform_points"

    def schema(self) -> str:
        return SITES

    def reader(self, schema) -> DataSourceReader:
        return _UniformReader(self.options)


def uniform_points(spark: SparkSession, n: int, partitions: int = 8, seed: int = 0) -> DataFrame:
    spark.dataSource.register(UniformPoints)
    return spark.read.format("uniform_points").option("n", n).option("partitions", partitions).option("seed", seed).load()


def read_points(spark: SparkSession, path: str, fmt: str = "parquet", schema: str = SITES) -> DataFrame:
    """Points from Parquet, CSV, JSON lines, ORC or text (one WKT point a line, with the id before a bar)."""
    if fmt == "text":
        line = spark.read.text(path)
        got = F.regexp_extract
        number = r"(-?[0-9.eE+]+)"
        pattern = rf"^(\d+)\|POINT \({number} {number}\)$"
        return line.select(got("value", pattern, 1).cast("long").alias("id"), got("value", pattern, 2).cast("double").alias("x"), got("value", pattern, 3).cast("double").alias("y"))
    return spark.read.schema(schema).format(fmt).load(path)


def write_points(df: DataFrame, path: str, fmt: str = "parquet") -> None:
    if fmt == "text":
        df = df.select(F.concat_ws("|", F.col("id").cast("string"), F.format_string("POINT (%s %s)", "x", "y")).alias("value"))
    df.write.mode("overwrite").format(fmt).save(path)


def wkt(poly: Column) -> Column:
    """Polygon of structs as text, ring closed."""
    ring = F.transform(F.concat(poly, F.slice(poly, 1, 1)), lambda v: F.concat_ws(" ", v["x"].cast("string"), v["y"].cast("string")))
    return F.concat(F.lit("POLYGON (("), F.concat_ws(", ", ring), F.lit("))"))


def points_from_rows(spark: SparkSession, rows: list[tuple[int, float, float]]) -> DataFrame:
    return spark.createDataFrame(rows, SITES)


def write_pairs(pairs: DataFrame, path: str | None, fmt: str = "parquet") -> None:
    """Pairs to files, or nowhere (``noop``) to time a join."""
    w = pairs.write.mode("overwrite").format(fmt)
    w.save(path) if path else w.save()
