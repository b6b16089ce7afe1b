"""Point sets: an id, planar coordinates, and payload that never enters the geometry."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Domain of all derived point sets.
BOX = (0.0, 0.0, 1000003.0, 1000003.0)


@dataclass(frozen=True)
class PointSet:
    """A DataFrame seen as points. ``on_null`` says what happens to rows without finite coordinates in the box."""

    df: DataFrame
    id: str = "id"
    x: str = "x"
    y: str = "y"
    payload: tuple[str, ...] = field(default=())
    box: tuple[float, float, float, float] = BOX
    on_null: str = "drop"

    @property
    def sites(self) -> DataFrame:
        """(id, x, y): only these columns are read by the geometry. Dates count as microseconds."""
        kinds = dict(self.df.dtypes)
        num = lambda c: F.unix_micros(F.col(c).cast("timestamp")).cast("double") if kinds[c] in ("timestamp", "date", "timestamp_ntz") else F.col(c).cast("double")
        out = self.df.select(F.col(self.id).cast("long").alias("id"), num(self.x).alias("x"), num(self.y).alias("y"))
        x0, y0, x1, y1 = self.box
        good = F.col("id").isNotNull() & F.col("x").between(x0, x1) & F.col("y").between(y0, y1) & ~F.isnan("x") & ~F.isnan("y")
        if self.on_null == "drop":
            return out.where(good)
        bad = F.raise_error(F.lit("a row has no id or no finite coordinates inside the box"))
        return out.where(F.when(good, F.lit(True)).otherwise(bad))

    @property
    def with_payload(self) -> DataFrame:
        return self.df.select(F.col(self.id).cast("long").alias("id"), *self.payload)


def collapse_duplicates(sites: DataFrame, duplicates: str = "share") -> tuple[DataFrame, DataFrame]:
    """One row per place, and the map (place id, id) back to the rows.

    ``share``: the rows of a place own its cell together. ``strict``: no place is strictly nearest to one of them, so
    they own nothing, but they still bound their neighbours. ``error``: such rows raise.
    """
    places = sites.groupBy("x", "y").agg(F.min("id").alias("id"), F.count("*").alias("n")).select("id", "x", "y", "n")
    if duplicates == "error":
        places = places.where(F.when(F.col("n") == 1, F.lit(True)).otherwise(F.raise_error(F.lit("two rows share a place"))))
    members = sites.join(places.select("x", "y", F.col("id").alias("place"), "n"), ["x", "y"]).select("place", "id", "n")
    if duplicates == "strict":
        members = members.where("n = 1")
    return places.select("id", "x", "y"), members.select("place", "id")


def hash_coordinate(k: Column, a: int) -> Column:
    """The fixed pseudo-random coordinate of a key."""
    k = k.cast("long")
    return F.pmod(F.pmod(k * k, F.lit(1000003)) * (k + a) + F.lit(7919 * a) * k + F.lit(a * a), F.lit(1000003)).cast("double")


def uniform(df: DataFrame, key: str, a: int, payload: tuple[str, ...] = ()) -> PointSet:
    """Points at pseudo-random integer places."""
    out = df.select(F.col(key).cast("long").alias("id"), hash_coordinate(F.col(key), a).alias("x"), hash_coordinate(F.col(key), a + 6).alias("y"), *payload)
    return PointSet(out, payload=payload)
