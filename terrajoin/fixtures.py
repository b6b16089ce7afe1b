"""Point sets derived from the given tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .points import PointSet, uniform

#: Fixed table, key and seed of the uniform sets.
UNIFORM = {
    "U-supp": ("supplier", "s_suppkey", 211),
    "U-cust": ("customer", "c_custkey", 101),
    "U-part": ("part", "p_partkey", 307),
    "U-ord": ("orders", "o_orderkey", 401),
    "U-ev": ("events", "event_id", 503),
}
#: Fixed filters of the skewed sets.
EVENTS = {
    "E-signup": "event_type = 'signup'",
    "E-purchase": "event_type = 'purchase'",
    "E-view": "event_type = 'view'",
    "E-click": "event_type = 'click'",
    "E-error": "event_type = 'error'",
    "E-view70": "event_type = 'view' and event_id % 10 < 7",
    "E-click70": "event_type = 'click' and event_id % 10 < 7",
    "E-error33": "event_type = 'error' and event_id % 3 = 0",
}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def points(spark: SparkSession, sf_dir: str, code: str, where: str | None = None, payload: tuple[str, ...] = ()) -> PointSet:
    """A point set by its code; ``where`` defines the set (it is no filter of the result)."""
    if code in UNIFORM:
        name, key, a = UNIFORM[code]
        df = table(spark, sf_dir, name)
        return uniform(df.where(where) if where else df, key, a, payload)
    if code in EVENTS:
        df = table(spark, sf_dir, "events").where(EVENTS[code])
        df = df.where(where) if where else df
        x = F.lit(1000003.0) * (F.unix_micros(F.col("ts").cast("timestamp")) - F.lit(1704067200000000)) / F.lit(2592000000000.0)
        y = F.lit(1000003.0) * F.col("value") / F.lit(600.0)
        return PointSet(df.select(F.col("event_id").alias("id"), x.alias("x"), y.alias("y"), *payload), payload=payload)
    if code in ("G-01", "G-23"):
        i = 0 if code == "G-01" else 2
        at = lambda k: (F.col("embedding").getItem(k).cast("double") + 1) * F.lit(1000003.0) / 2
        return PointSet(table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("id"), at(i).alias("x"), at(i + 1).alias("y"), *payload), payload=payload)
    if code == "D-part":
        scale = F.lit(20000.0) * F.col("p_size"), F.lit(400.0) * F.col("p_retailprice")
        return PointSet(table(spark, sf_dir, "part").select(F.col("p_partkey").alias("id"), scale[0].alias("x"), scale[1].alias("y"), *payload), payload=payload)
    raise KeyError(code)
