"""Cells of a whole point set: seed, certify, correct.

Every tile gets its own points, those of a margin around it, and a coarse sample of the whole set. A cell cut by these
contains the true cell. Its reach discs (around each vertex, through the site) hold every site that could still cut it,
so a cell whose discs lie in the widened tile is exact. For the few others the sites of the tiles that their discs touch
are fetched once; by convexity that one fetch is enough.
"""

from __future__ import annotations

import tempfile
import uuid

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import kernel as K
from ..points import PointSet
from .tiles import TILE_POINTS, Tiles, plan

#: Side part by which a tile is widened, and cells of the coarse sample along a side.
MARGIN, COARSE = 0.2, 32
CELL = pa.schema([("id", pa.int64()), ("x", pa.float64()), ("y", pa.float64()), ("poly", pa.list_(pa.float64())), ("exact", pa.bool_())])
CELL_DDL = "id long, x double, y double, poly array<double>, exact boolean"


def shared_dir(spark) -> str:
    """The session's checkpoint folder. Where none is set a new one of this machine serves, if all tasks run on it; on a
    cluster that is an error."""
    sc = spark.sparkContext
    if sc.getCheckpointDir() is None:
        folder = spark.conf.get("spark.checkpoint.dir", None)
        if folder is None:
            if not sc.master.startswith("local") or sc.master.startswith("local-cluster"):
                raise ValueError("spark.checkpoint.dir must name a folder that driver and executors share")
            folder = tempfile.mkdtemp(prefix="shared-")
        sc.setCheckpointDir(folder)
    return sc.getCheckpointDir()


def materialise(df: DataFrame, path: str | None = None) -> DataFrame:
    """Write a frame to the shared folder (or ``path``) and read it again."""
    spark = df.sparkSession
    if path is None:
        path = f"{shared_dir(spark).rstrip('/')}/stored-{uuid.uuid4().hex}"
        p = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
        p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(p)
    df.write.mode("overwrite").parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def points_of(batch) -> np.ndarray:
    return np.stack([batch.column("x").to_numpy(), batch.column("y").to_numpy()], axis=1)


def lists(poly: np.ndarray, size: np.ndarray) -> pa.ListArray:
    values, offsets = K.flat(poly, size)
    return pa.ListArray.from_arrays(pa.array(offsets), pa.array(values))


def polygons(column) -> tuple[np.ndarray, np.ndarray]:
    column = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    if isinstance(column, pa.ChunkedArray):
        column = pa.concat_arrays(column.chunks) if column.num_chunks else pa.array([], pa.list_(pa.float64()))
    return K.padded_flat(column.values.to_numpy(), column.offsets.to_numpy())


def coarse_sample(sites: DataFrame, box: tuple) -> np.ndarray:
    """One site of each cell of a coarse grid: a fixed bound, whatever the input."""
    x0, y0, x1, y1 = box
    at = lambda c, lo, hi: F.floor((F.col(c) - lo) / (hi - lo) * COARSE)
    got = sites.groupBy(at("x", x0, x1), at("y", y0, y1)).agg(F.min(F.struct("id", "x", "y")).alias("s")).select("s.x", "s.y").limit((COARSE + 1) ** 2).collect()
    return np.array([tuple(r) for r in got], float).reshape(-1, 2)


def spread(sites: DataFrame, tiles: Tiles, margin: float = MARGIN, keep: tuple[str, ...] = ()) -> DataFrame:
    """(tile, id, x, y, core): each point in its own tile and in those whose margin it touches."""

    def run(batches):
        for batch in batches:
            xy = points_of(batch)
            row, tile = tiles.route(np.hstack([xy, xy]), margin)
            core = tiles.home(xy)[row] == tile
            yield pa.RecordBatch.from_arrays([pa.array(tile), *(batch.column(c).take(pa.array(row)) for c in ("id", "x", "y")), pa.array(core)], names=["tile", "id", "x", "y", "core"])

    return sites.select("id", "x", "y").mapInArrow(run, "tile long, id long, x double, y double, core boolean")


def certified(poly: np.ndarray, size: np.ndarray, sites: np.ndarray, area: tuple, box: tuple) -> np.ndarray:
    """Whether each cell's reach discs lie in ``area``; beyond the box there are no sites."""
    v = np.arange(poly.shape[1])[None, :] < size[:, None]
    r = np.hypot(poly[:, :, 0] - sites[:, None, 0], poly[:, :, 1] - sites[:, None, 1])
    ok = np.ones(len(poly), bool)
    for axis in (0, 1):
        if area[axis] > box[axis]:
            ok &= np.where(v, poly[:, :, axis] - r, np.inf).min(axis=1) >= area[axis]
        if area[axis + 2] < box[axis + 2]:
            ok &= np.where(v, poly[:, :, axis] + r, -np.inf).max(axis=1) <= area[axis + 2]
    return ok


def discs_box(poly: np.ndarray, size: np.ndarray, sites: np.ndarray) -> np.ndarray:
    """Bounding boxes of the reach discs."""
    v = np.arange(poly.shape[1])[None, :] < size[:, None]
    r = np.hypot(poly[:, :, 0] - sites[:, None, 0], poly[:, :, 1] - sites[:, None, 1])
    cols = [np.where(v, poly[:, :, a] - r, np.inf).min(axis=1) for a in (0, 1)] + [np.where(v, poly[:, :, a] + r, -np.inf).max(axis=1) for a in (0, 1)]
    return np.stack(cols, axis=1)


def seeded(sites: DataFrame, tiles: Tiles, targets: DataFrame | None = None, margin: float = MARGIN) -> DataFrame:
    """First cells, each marked exact or not."""
    box, sample = tiles.box, coarse_sample(sites, tiles.box)
    rows = spread(sites, tiles, margin)
    if targets is not None:
        rows = rows.join(targets.select(F.col("id").alias("id"), F.lit(True).alias("t")), "id", "left").withColumn("core", F.col("core") & F.col("t").isNotNull()).drop("t")

    def run(key, group):
        core = group.column("core").to_numpy(zero_copy_only=False).astype(bool)
        xy = np.stack([group.column("x").to_numpy(), group.column("y").to_numpy()], axis=1)
        own, ids = xy[core], group.column("id").to_numpy()[core]
        if not len(own):
            return CELL.empty_table()
        poly, size = K.cells(own, np.concatenate([xy, sample]), box)
        ok = certified(poly, size, own, tiles.tile_box(int(key[0].as_py()), margin), box)
        return pa.table([pa.array(ids), pa.array(own[:, 0]), pa.array(own[:, 1]), lists(poly, size), pa.array(ok)], schema=CELL)

    return rows.groupBy("tile").applyInArrow(run, CELL_DDL)


def corrected(open_cells: DataFrame, sites: DataFrame, tiles: Tiles) -> DataFrame:
    """Exact cells of those that weren't certified: the sites in their discs come from all tiles the discs touch."""
    box = tiles.box

    def ask(batches):
        for batch in batches:
            xy = points_of(batch)
            poly, size = polygons(batch.column("poly"))
            row, tile = tiles.route(discs_box(poly, size, xy))
            yield pa.RecordBatch.from_arrays([pa.array(tile), *(batch.column(c).take(pa.array(row)) for c in ("id", "x", "y", "poly"))], names=["tile", "id", "x", "y", "poly"])

    def at_home(batches):
        for batch in batches:
            yield pa.RecordBatch.from_arrays([pa.array(tiles.home(points_of(batch))), batch.column("x"), batch.column("y")], names=["tile", "x", "y"])

    asked_ddl = "id long, x double, y double, poly array<double>, near array<double>"
    nothing = pa.schema([("id", pa.int64()), ("x", pa.float64()), ("y", pa.float64()), ("poly", pa.list_(pa.float64())), ("near", pa.list_(pa.float64()))]).empty_table()

    def fetch(left, right):
        if not left.num_rows:
            return nothing
        xy = np.stack([right.column("x").to_numpy(), right.column("y").to_numpy()], axis=1)
        poly, size = polygons(left.column("poly"))
        own = np.stack([left.column("x").to_numpy(), left.column("y").to_numpy()], axis=1)
        found = []
        for k in range(len(own)):
            p = poly[k, : size[k]]
            r = np.hypot(*(p - own[k]).T)
            inside = (np.hypot(xy[:, None, 0] - p[None, :, 0], xy[:, None, 1] - p[None, :, 1]) < r[None, :] * (1 + 1e-12)).any(axis=1)
            found.append(xy[inside].ravel())
        sizes = np.array([len(f) for f in found])
        offsets = np.concatenate([[0], np.cumsum(sizes)]).astype(np.int32)
        near = pa.ListArray.from_arrays(pa.array(offsets), pa.array(np.concatenate(found) if found else np.empty(0)))
        return pa.table([left.column("id"), left.column("x"), left.column("y"), left.column("poly"), near], names=["id", "x", "y", "poly", "near"])

    def again(batches):
        for batch in batches:
            own = points_of(batch)
            poly, size = polygons(batch.column("poly"))
            for k, near in enumerate(batch.column("near").to_pylist()):
                others = np.array(near, float).reshape(-1, 2)
                d = ((others - own[k]) ** 2).sum(axis=1)
                p, s = poly[k : k + 1], size[k : k + 1]
                for o in others[np.argsort(d)]:
                    if (o == own[k]).all():
                        continue
                    p, s = K.clip(p, s, *K.bisector(own[k : k + 1], o[None]))
                if p.shape[1] > poly.shape[1]:
                    poly = np.concatenate([poly, np.zeros((len(poly), p.shape[1] - poly.shape[1], 2))], axis=1)
                poly[k, : p.shape[1]], size[k] = p[0], s[0]
            yield pa.RecordBatch.from_arrays([batch.column("id"), batch.column("x"), batch.column("y"), lists(poly, size), pa.array(np.ones(len(own), bool))], schema=CELL)

    asked = open_cells.mapInArrow(ask, "tile long, id long, x double, y double, poly array<double>")
    homes = sites.select("x", "y").mapInArrow(at_home, "tile long, x double, y double")
    got = asked.groupBy("tile").cogroup(homes.groupBy("tile")).applyInArrow(fetch, asked_ddl)
    gathered = got.groupBy("id").agg(F.first("x").alias("x"), F.first("y").alias("y"), F.first("poly").alias("poly"), F.flatten(F.collect_list("near")).alias("near"))
    return gathered.mapInArrow(again, CELL_DDL)


def diagram(points: PointSet | DataFrame, targets: DataFrame | None = None, tiles: Tiles | None = None, tile_points: int = TILE_POINTS, margin: float = MARGIN, box: tuple | None = None) -> DataFrame:
    """(id, x, y, poly, exact) of every site, or of ``targets`` (ids) among all sites. Places must be distinct."""
    sites = points.sites if isinstance(points, PointSet) else points
    box = box or (points.box if isinstance(points, PointSet) else tiles.box)
    tiles = tiles or plan(sites, box, tile_points)
    first = materialise(seeded(sites, tiles, targets, margin))
    return first.where("exact").unionByName(corrected(first.where("not exact"), sites, tiles))


def as_structs(cells: DataFrame) -> DataFrame:
    """The public form of cells: vertices as structs, bounding box and reach."""
    v = F.transform(F.sequence(F.lit(0), (F.size("poly") / 2).cast("int") - 1), lambda i: F.struct(F.get("poly", 2 * i).alias("x"), F.get("poly", 2 * i + 1).alias("y")))
    side = lambda f, a: f(F.transform("vertices", lambda p: p[a]))
    out = cells.where(F.size("poly") > 5).withColumn("vertices", v)
    mbr = F.struct(side(F.array_min, "x").alias("x0"), side(F.array_min, "y").alias("y0"), side(F.array_max, "x").alias("x1"), side(F.array_max, "y").alias("y1"))
    far = F.array_max(F.transform("vertices", lambda p: F.hypot(p["x"] - F.col("x"), p["y"] - F.col("y"))))
    return out.select("id", "x", "y", F.col("vertices").alias("poly"), mbr.alias("mbr"), far.alias("reach"), "exact")
