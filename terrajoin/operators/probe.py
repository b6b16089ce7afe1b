"""Probing a point set with polygons, case by case, in order and step by step."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQueryListener

from ..functions import columns as C
from ..plans.diagram import MARGIN, coarse_sample, diagram, materialise, points_of, seeded, spread
from ..plans.tiles import Tiles, plan
from ..points import PointSet
from .join import cover, lazy_join, overlap_join


def probe(polygons: DataFrame, p: PointSet, tiles: Tiles | None = None) -> DataFrame:
    """(p_id, q_id): the points of P whose cells overlap each convex polygon (id, poly as flat coordinates)."""
    return lazy_join(p.sites, polygons, tiles or plan(p.sites, p.box))


def classify(candidates: DataFrame, shortcut_inside: bool = True) -> DataFrame:
    """What can be said of a pair without the point's cell. ``candidates`` has a polygon ``t`` (structs), a site (px, py)
    and a witness (wx, wy) of the same set; ``case`` is "inside", "dominated" or "undecided"."""
    inside = C.contains("t", "px", "py") if shortcut_inside else F.lit(False)
    other = (F.col("px") != F.col("wx")) | (F.col("py") != F.col("wy"))
    return candidates.withColumn("case", F.when(inside, "inside").when(other & C.dominated("px", "py", "wx", "wy", "t"), "dominated").otherwise("undecided"))


def classified_pairs(p: PointSet, q: PointSet, reach: float) -> DataFrame:
    """(p_id, q_id, case) for the points of P within ``reach`` of each Q cell's site, the nearest of them as witness."""
    from .neighbours import distance_join

    return _classified(p, q, distance_join(p, q, reach).select("p_id", "q_id"), diagram(q))


def _classified(p: PointSet, q: PointSet, near: DataFrame, cells: DataFrame) -> DataFrame:
    from .neighbours import all_nn

    cells = cells.select(F.col("id").alias("q_id"), C.structs("poly").alias("t"))
    best = all_nn(q, p).select(F.col("l_id").alias("q_id"), F.col("p_id").alias("w_id"))
    at = p.sites
    site = at.select(F.col("id").alias("p_id"), F.col("x").alias("px"), F.col("y").alias("py"))
    witness = at.select(F.col("id").alias("w_id"), F.col("x").alias("wx"), F.col("y").alias("wy"))
    rows = near.join(best, "q_id").join(site, "p_id").join(witness, "w_id").join(cells, "q_id")
    return classify(rows).select("p_id", "q_id", "case")


#: Points of P of a tile in which cells of Q look for the points inside them.
FEW = 16


def inside_pairs(p: PointSet, cells: DataFrame) -> DataFrame:
    """(p_id, q_id): the points of P in or on each cell."""
    tiles = plan(p.sites, p.box, FEW)

    def home(batches):
        for batch in batches:
            yield pa.RecordBatch.from_arrays([pa.array(tiles.home(points_of(batch))), *(batch.column(c) for c in ("id", "x", "y"))], names=["tile", "p_id", "px", "py"])

    at = p.sites.select("id", "x", "y").mapInArrow(home, "tile long, p_id long, px double, py double")
    asked = cover(cells, tiles).select("tile", F.col("id").alias("q_id"), C.structs("poly").alias("t"))
    return at.join(asked, "tile").where(C.contains("t", "px", "py")).select("p_id", "q_id")


def case_counts(p: PointSet, q: PointSet, reach: float, pairs: DataFrame) -> DataFrame:
    """(case, hit, n) of the pairs within ``reach`` that lie inside a cell or are results (``pairs``), and of all others
    only where these leave none undecided. A pair that is neither inside nor a result can't contradict what the cases say,
    so that the far more numerous pairs within ``reach`` needn't be made."""
    cells = materialise(diagram(q))
    a, b = (s.sites.select(F.col("id").alias(f"{n}_id"), F.col("x").alias(f"{n}x"), F.col("y").alias(f"{n}y")) for s, n in ((p, "p"), (q, "q")))
    some = pairs.select("p_id", "q_id").unionByName(inside_pairs(p, cells)).distinct().join(a, "p_id").join(b, "q_id")
    some = some.where(F.expr(f"(px - qx) * (px - qx) + (py - qy) * (py - qy) <= {float(reach) * float(reach)!r}D")).select("p_id", "q_id")
    hits = pairs.select("p_id", "q_id", F.lit(True).alias("hit"))
    count = lambda cases: materialise(cases.join(hits, ["p_id", "q_id"], "left").groupBy("case", F.coalesce("hit", F.lit(False)).alias("hit")).agg(F.count("*").alias("n")))
    found = count(_classified(p, q, some, cells))
    return found if not found.where("case = 'undecided'").isEmpty() else count(classified_pairs(p, q, reach))


def ordered(p: PointSet, curve: str = "hilbert", bits: int = 16, partitions: int | None = None) -> DataFrame:
    """Sites dealt and sorted along a curve, so that neighbours come soon after each other: "hilbert", "morton" or by
    "leaf" (the tiles' codes)."""
    x0, y0, x1, y1 = p.box
    n = 1 << bits
    cell = lambda c, lo, hi: F.least(F.floor((F.col(c) - lo) / (hi - lo) * n), F.lit(n - 1)).cast("long")
    ix, iy = cell("x", x0, x1), cell("y", y0, y1)
    if curve == "leaf":
        rows = spread(p.sites, plan(p.sites, p.box), 0.0).where("core").select("id", "x", "y", F.col("tile").alias("key"))
    else:
        rows = p.sites.withColumn("key", C.hilbert(ix, iy, bits) if curve == "hilbert" else C.morton(ix, iy, bits))
    parts = partitions or int(p.df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return rows.repartitionByRange(parts, "key").sortWithinPartitions("key", "id")


def overlap_iter(p: PointSet, q: PointSet, **kw) -> Iterator[tuple[int, int]]:
    """Pairs one partition at a time: the first ones are there when the first tiles are done."""
    for row in overlap_join(p, q, "lazy", **kw).toLocalIterator():
        yield row["p_id"], row["q_id"]


def engine_costs(p: PointSet, tile_points: int = 1000, margin: float = MARGIN) -> DataFrame:
    """(sites, tiles, replication, certified): rows that the tiles' margins add, and the part of the cells that the
    first round certifies."""
    tiles = plan(p.sites, p.box, tile_points)
    rows = spread(p.sites, tiles, margin).agg(F.count("*").alias("rows"), F.count_if("core").alias("sites"), F.countDistinct("tile").alias("tiles"))
    first = seeded(p.sites, tiles, margin=margin).agg(F.avg(F.col("exact").cast("double")).alias("certified"))
    return rows.crossJoin(first).select("sites", "tiles", F.round(F.col("rows") / F.col("sites"), 4).alias("replication"), F.round("certified", 4).alias("certified"))


def group_centroid(cells: DataFrame, key: str, weight: str = "area") -> DataFrame:
    """(key, x, y): middle of each group of polygons (structs in ``poly``), by their areas or plainly."""
    c = C.centroid("poly", weight)
    w = C.area("poly") if weight == "area" else F.lit(1.0)
    rows = cells.select(key, c.alias("c"), w.alias("w"))
    return rows.groupBy(key).agg((F.sum(F.col("c.x") * F.col("w")) / F.sum("w")).alias("x"), (F.sum(F.col("c.y") * F.col("w")) / F.sum("w")).alias("y"))


def sample_bound(p: PointSet) -> int:
    """Sites of the coarse sample that every tile gets."""
    return len(coarse_sample(p.sites, p.box))


class ProgressLog(StreamingQueryListener):
    """Rows and milliseconds of each micro-batch of the queries it listens to."""

    def __init__(self):
        self.batches: list[tuple[str, int, int, int]] = []

    def onQueryStarted(self, event):  # noqa: N802
        pass

    def onQueryProgress(self, event):  # noqa: N802
        e = event.progress
        late = sum(s.numRowsDroppedByWatermark for s in e.stateOperators)
        self.batches.append((str(e.id), e.batchId, e.numInputRows, late))

    def onQueryTerminated(self, event):  # noqa: N802
        pass
