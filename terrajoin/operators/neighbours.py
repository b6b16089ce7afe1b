"""Distance-based operators that the overlap join is compared with, on tiles instead of cross products."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import columns as C
from ..plans.diagram import points_of
from ..plans.tiles import TILE_POINTS, Tiles, plan
from ..points import PointSet


def _sites(p) -> DataFrame:
    return p.sites if isinstance(p, PointSet) else p


def _d2(ax, ay, bx, by):
    return (ax - bx) * (ax - bx) + (ay - by) * (ay - by)


def distance_join(p, q, eps: float) -> DataFrame:
    """(p_id, q_id, d) of pairs at a distance of at most ``eps``: P visits its own and the eight next cells of a grid of
    that width, Q stays in its own."""
    step = float(eps) if eps > 0 else 1.0
    cell = lambda c: F.floor(F.col(c) / F.lit(step)).cast("long")
    around = F.array(*[F.struct(F.lit(i).alias("i"), F.lit(j).alias("j")) for i in (-1, 0, 1) for j in (-1, 0, 1)])
    a = _sites(p).select(F.col("id").alias("p_id"), F.col("x").alias("px"), F.col("y").alias("py"), cell("x").alias("cx"), cell("y").alias("cy"), F.explode(around).alias("o"))
    a = a.select("p_id", "px", "py", (F.col("cx") + F.col("o.i")).alias("gx"), (F.col("cy") + F.col("o.j")).alias("gy"))
    b = _sites(q).select(F.col("id").alias("q_id"), F.col("x").alias("qx"), F.col("y").alias("qy"), cell("x").alias("gx"), cell("y").alias("gy"))
    d2 = _d2(F.col("px"), F.col("py"), F.col("qx"), F.col("qy"))
    return a.join(b, ["gx", "gy"]).where(d2 <= F.lit(float(eps) * float(eps))).select("p_id", "q_id", F.sqrt(d2).alias("d"))


def closest_pairs(p, q, k: int, box=None) -> DataFrame:
    """(rank, p_id, q_id, d) of the k smallest distances, ties by ids. The width of the grid doubles until k pairs are
    found within it; the first width is what k pairs need if both sets are spread evenly."""
    box = box or (p.box if isinstance(p, PointSet) else None)
    n, m = _sites(p).count(), _sites(q).count()
    if not n or not m:
        return distance_join(p, q, 0.0).select(F.lit(1).alias("rank"), "p_id", "q_id", "d").where("false")
    eps = max(1e-9, (box[2] - box[0]) * float(np.sqrt(k / (np.pi * n * m))))
    while True:
        found = distance_join(p, q, eps)
        if eps > 2 * (box[2] - box[0]) or found.limit(k).count() >= min(k, n * m):
            break
        eps *= 2
    top = found.orderBy("d", "p_id", "q_id").limit(k)
    return top.select(F.row_number().over(Window.orderBy("d", "p_id", "q_id")).cast("long").alias("rank"), "p_id", "q_id", "d")


NEAR = "l_id long, p_id long, d2 double"


def all_nn(places, sites, box=None, tiles: Tiles | None = None, tile_points: int = TILE_POINTS, margin: float = 0.25) -> DataFrame:
    """(l_id, p_id, d2): the nearest site of each place, ties by the smaller id.

    A place is answered in its tile if the nearest site there is nearer than the widened tile's side; the others ask all
    tiles that their circle touches and take the best answer.
    """
    from ..plans.diagram import materialise, spread

    s, l = _sites(sites), _sites(places)
    box = box or (sites.box if isinstance(sites, PointSet) else tiles.box)
    tiles = tiles or plan(s, box, tile_points)

    def home(batches):
        for batch in batches:
            yield pa.RecordBatch.from_arrays([pa.array(tiles.home(points_of(batch))), *(batch.column(c) for c in ("id", "x", "y"))], names=["tile", "id", "x", "y"])

    ddl = NEAR + ", x double, y double, sure boolean"
    names = ["l_id", "p_id", "d2", "x", "y", "sure"]

    def nearest(xy, ids, at):
        order = np.argsort(ids, kind="stable")
        xy, ids = xy[order], ids[order]
        best, d = np.empty(len(at), np.int64), np.empty(len(at))
        for k in range(0, len(at), 256):
            dd = ((at[k : k + 256, None] - xy[None]) ** 2).sum(axis=2)
            best[k : k + 256] = dd.argmin(axis=1)
            d[k : k + 256] = dd.min(axis=1)
        return ids[best], d

    def run(key, left, right):
        at = np.stack([right.column("x").to_numpy(), right.column("y").to_numpy()], axis=1)
        xy = np.stack([left.column("x").to_numpy(), left.column("y").to_numpy()], axis=1)
        if not len(at):
            ids, d, sure = np.empty(0, np.int64), np.empty(0), np.empty(0, bool)
        elif not len(xy):
            ids, d, sure = np.full(len(at), -1), np.full(len(at), 16e12), np.zeros(len(at), bool)
        else:
            ids, d = nearest(xy, left.column("id").to_numpy(), at)
            x0, y0, x1, y1 = tiles.tile_box(int(key[0].as_py()), margin)
            r, sure = np.sqrt(d), np.ones(len(at), bool)
            for low, high, lo, hi, c in ((x0, x1, box[0], box[2], 0), (y0, y1, box[1], box[3], 1)):
                sure &= ((at[:, c] - r > low) | (low <= lo)) & ((at[:, c] + r < high) | (high >= hi))
        return pa.table([right.column("id"), pa.array(ids, pa.int64()), pa.array(d), pa.array(at[:, 0]), pa.array(at[:, 1]), pa.array(sure)], names=names)

    def ask(batches):
        for batch in batches:
            at, r = points_of(batch), np.sqrt(batch.column("d2").to_numpy())[:, None]
            row, tile = tiles.route(np.hstack([at - r, at + r]))
            yield pa.RecordBatch.from_arrays([pa.array(tile), *(batch.column(c).take(pa.array(row)) for c in ("l_id", "x", "y"))], names=["tile", "id", "x", "y"])

    near = spread(s, tiles, margin)
    first = materialise(near.groupBy("tile").cogroup(l.select("id", "x", "y").mapInArrow(home, "tile long, id long, x double, y double").groupBy("tile")).applyInArrow(run, ddl))
    late = first.where("not sure").mapInArrow(ask, "tile long, id long, x double, y double")
    own = s.select("id", "x", "y").mapInArrow(home, "tile long, id long, x double, y double")
    again = own.groupBy("tile").cogroup(late.groupBy("tile")).applyInArrow(run, ddl).where("p_id >= 0")
    best = again.groupBy("l_id").agg(F.min(F.struct("d2", "p_id")).alias("b")).select("l_id", F.col("b.p_id").alias("p_id"), F.col("b.d2").alias("d2"))
    return first.where("sure").select("l_id", "p_id", "d2").unionByName(best)


def nearest(sites, x: float, y: float, k: int = 1) -> DataFrame:
    """The k nearest sites of a place."""
    d2 = _d2(F.col("x"), F.col("y"), F.lit(float(x)), F.lit(float(y)))
    return _sites(sites).select(F.col("id").alias("p_id"), d2.alias("d2")).orderBy("d2", "p_id").limit(k)


def nearest_k(places, sites, k: int, tile_points: int = TILE_POINTS, margin: float = 0.25) -> DataFrame:
    """(l_id, rank, p_id) of each place's k nearest sites, ties by the smaller id, as a lateral join with a limit per row
    gives them.

    A place is answered in its tile if the k-th nearest site there is nearer than the widened tile's side. The others ask
    all tiles that a circle touches which holds k sites: that of the k-th one met, or else of the whole box. Tiles in
    which places crowd are dealt to several tasks.
    """
    from ..plans.diagram import materialise, spread
    from .join import crowded

    s, l = _sites(sites), _sites(places)
    box = sites.box
    tiles = plan(s, box, max(tile_points, 4 * k))
    parts = crowded(l, tiles, 8 * tile_points)
    whole = 4 * ((box[2] - box[0]) ** 2 + (box[3] - box[1]) ** 2)

    def dealt(row, tile, batch, names):
        n = np.array([parts.get(t, 1) for t in tile.tolist()], np.int64)
        part = batch.column(names[0]).to_numpy()[row] % n
        return pa.RecordBatch.from_arrays([pa.array(tile), pa.array(part), *(batch.column(c).take(pa.array(row)) for c in names)], names=["tile", "part", "id", "x", "y"])

    def home(batches):
        for batch in batches:
            yield dealt(np.arange(batch.num_rows), tiles.home(points_of(batch)), batch, ["id", "x", "y"])

    def ask(batches):
        for batch in batches:
            at, r = points_of(batch), np.sqrt(batch.column("d2").to_numpy())[:, None] * (1 + 1e-12)
            yield dealt(*tiles.route(np.hstack([at - r, at + r])), batch, ["l_id", "x", "y"])

    def repeated(batches):
        for batch in batches:
            n = np.array([parts.get(t, 1) for t in batch.column("tile").to_pylist()], np.int64)
            row = np.repeat(np.arange(len(n)), n)
            part = np.arange(len(row)) - np.repeat(np.cumsum(n) - n, n)
            yield pa.RecordBatch.from_arrays([pa.array(part), *(batch.column(c).take(pa.array(row)) for c in ("tile", "id", "x", "y"))], names=["part", "tile", "id", "x", "y"])

    names = ["l_id", "p_id", "d2", "x", "y", "sure"]
    ddl = NEAR + ", x double, y double, sure boolean"

    def run(key, left, right):
        at = np.stack([right.column("x").to_numpy(), right.column("y").to_numpy()], axis=1)
        xy = np.stack([left.column("x").to_numpy(), left.column("y").to_numpy()], axis=1)
        own = left.column("id").to_numpy()
        order = np.argsort(own, kind="stable")
        xy, own = xy[order], own[order]
        m, n = min(k, len(own)), len(at)
        best, d = np.empty((n, m), np.int64), np.empty((n, m))
        for a in range(0, n, 256):
            dd = ((at[a : a + 256, None] - xy[None]) ** 2).sum(axis=2)
            # all that are as near as the k-th take part, so that ties go by id
            last = np.partition(dd, m - 1, axis=1)[:, m - 1 : m] if m else dd[:, :0]
            near = np.argsort(np.where(dd <= last, dd, np.inf), axis=1, kind="stable")[:, :m] if m else np.empty((len(dd), 0), np.int64)
            best[a : a + 256], d[a : a + 256] = own[near], np.take_along_axis(dd, near, axis=1)
        sure = np.full(n, m == k)
        if m == k:
            x0, y0, x1, y1 = tiles.tile_box(int(key[0].as_py()), margin)
            r = np.sqrt(d[:, -1])
            for low, high, lo, hi, c in ((x0, x1, box[0], box[2], 0), (y0, y1, box[1], box[3], 1)):
                sure &= ((at[:, c] - r > low) | (low <= lo)) & ((at[:, c] + r < high) | (high >= hi))
        elif not m and n:  # a row for each place, so that it asks elsewhere
            best, d, m = np.full((n, 1), -1), np.full((n, 1), float(whole)), 1
        row = np.repeat(np.arange(n), m)
        return pa.table([right.column("id").take(pa.array(row)), pa.array(best.ravel()), pa.array(d.ravel()), pa.array(at[row, 0]), pa.array(at[row, 1]), pa.array(sure[row])], names=names)

    tiled = "tile long, part long, id long, x double, y double"
    near = spread(s, tiles, margin).select("tile", "id", "x", "y").mapInArrow(repeated, "part long, tile long, id long, x double, y double")
    first = materialise(near.groupBy("tile", "part").cogroup(l.select("id", "x", "y").mapInArrow(home, tiled).groupBy("tile", "part")).applyInArrow(run, ddl))
    reach = F.when(F.count_if(F.col("p_id") >= 0) == k, F.max("d2")).otherwise(F.lit(float(whole)))
    late = first.where("not sure").groupBy("l_id", "x", "y").agg(reach.alias("d2")).mapInArrow(ask, tiled)
    own = s.select("id", "x", "y").mapInArrow(lambda b: _homes(b, tiles), "tile long, id long, x double, y double").mapInArrow(repeated, "part long, tile long, id long, x double, y double")
    again = own.groupBy("tile", "part").cogroup(late.groupBy("tile", "part")).applyInArrow(run, ddl).where("p_id >= 0")
    w = Window.partitionBy("l_id").orderBy("d2", "p_id")
    ranked = first.where("sure").select("l_id", "p_id", "d2").unionByName(again.select("l_id", "p_id", "d2")).select("l_id", F.row_number().over(w).cast("long").alias("rank"), "p_id")
    return ranked.where(F.col("rank") <= k)


def _homes(batches, tiles: Tiles):
    for batch in batches:
        yield pa.RecordBatch.from_arrays([pa.array(tiles.home(points_of(batch))), *(batch.column(c) for c in ("id", "x", "y"))], names=["tile", "id", "x", "y"])


def reverse_nn(p, q, **kw) -> DataFrame:
    """(p_id, q_ids): for each site of P the places of Q whose nearest site it is."""
    return all_nn(q, p, **kw).groupBy("p_id").agg(F.array_sort(F.collect_list("l_id")).alias("q_ids"))


def locate(places, p, q=None, **kw) -> DataFrame:
    """(l_id, p_id[, q_id]): in whose territory each place lies."""
    a = all_nn(places, p, **kw).select("l_id", "p_id")
    return a if q is None else a.join(all_nn(places, q, **kw).select("l_id", F.col("p_id").alias("q_id")), "l_id")


def grouped_nn(places, p, q, plan_: str = "allnn", **kw) -> DataFrame:
    """(p_id, q_id, n): how many places have p and q as their nearest sites.

    ``allnn`` joins the two nearest-neighbour lists of all places. ``overlap`` joins the sets first and then counts the
    places of each shared region, found through the tiles of the regions; worth it where regions are stored.
    """
    if plan_ == "allnn":
        return locate(places, p, q, **kw).groupBy("p_id", "q_id").agg(F.count("*").cast("long").alias("n"))
    from ..plans.diagram import polygons
    from .join import overlap_join

    regions = overlap_join(p, q, "lazy", what="regions")
    box = p.box
    tiles = plan(_sites(places), box, kw.get("tile_points", TILE_POINTS))

    def cover(batches):
        from ..functions import kernel as K

        for batch in batches:
            poly, size = polygons(batch.column("poly"))
            row, tile = tiles.route(K.bounds(poly, size))
            yield pa.RecordBatch.from_arrays([pa.array(tile), *(batch.column(c).take(pa.array(row)) for c in ("p_id", "q_id", "poly"))], names=["tile", "p_id", "q_id", "poly"])

    def home(batches):
        for batch in batches:
            yield pa.RecordBatch.from_arrays([pa.array(tiles.home(points_of(batch))), *(batch.column(c) for c in ("id", "x", "y"))], names=["tile", "id", "x", "y"])

    def count(left, right):
        if not left.num_rows or not right.num_rows:
            return pa.table({"p_id": pa.array([], pa.int64()), "q_id": pa.array([], pa.int64()), "n": pa.array([], pa.int64())})
        poly, size = polygons(left.column("poly"))
        xy = np.stack([right.column("x").to_numpy(), right.column("y").to_numpy()], axis=1)
        # a place belongs to the region that contains it most deeply, so a place on a border counts once
        best, owner = np.full(len(xy), -np.inf), np.full(len(xy), -1)
        for k in range(len(poly)):
            v = poly[k, : size[k]]
            u = np.roll(v, -1, axis=0) - v
            length = np.hypot(u[:, 0], u[:, 1])
            v, u, length = v[length > 0], u[length > 0], length[length > 0]
            depth = ((u[None, :, 0] * (xy[:, None, 1] - v[None, :, 1]) - u[None, :, 1] * (xy[:, None, 0] - v[None, :, 0])) / length).min(axis=1)
            hit = depth > best
            best[hit], owner[hit] = depth[hit], k
        n = np.bincount(owner[owner >= 0], minlength=len(poly))
        hit = n > 0
        return pa.table({"p_id": left.column("p_id").to_numpy()[hit], "q_id": left.column("q_id").to_numpy()[hit], "n": n[hit].astype(np.int64)})

    a = regions.select("p_id", "q_id", "poly").mapInArrow(cover, "tile long, p_id long, q_id long, poly array<double>")
    b = _sites(places).select("id", "x", "y").mapInArrow(home, "tile long, id long, x double, y double")
    return a.groupBy("tile").cogroup(b.groupBy("tile")).applyInArrow(count, "p_id long, q_id long, n long").groupBy("p_id", "q_id").agg(F.sum("n").alias("n"))


def within_box(sites, x0: float, y0: float, x1: float, y1: float) -> DataFrame:
    return _sites(sites).where(F.col("x").between(x0, x1) & F.col("y").between(y0, y1))


def within_poly(sites, corners: list[tuple[float, float]]) -> DataFrame:
    poly = F.array(*[C.point(F.lit(float(x)), F.lit(float(y))) for x, y in corners])
    return _sites(sites).where(C.contains(poly, "x", "y"))


def distance_contrast(p, q, k: int, pairs: DataFrame) -> DataFrame:
    """(kind, p_id, q_id): close pairs that aren't results of the overlap join, and results farther than each of them."""
    near = closest_pairs(p, q, k)
    missing = near.join(pairs, ["p_id", "q_id"], "left_anti")
    a, b = _sites(p).select(F.col("id").alias("p_id"), F.col("x").alias("px"), F.col("y").alias("py")), _sites(q).select(F.col("id").alias("q_id"), F.col("x").alias("qx"), F.col("y").alias("qy"))
    far = pairs.join(a, "p_id").join(b, "q_id").withColumn("d", F.sqrt(_d2(F.col("px"), F.col("py"), F.col("qx"), F.col("qy"))))
    limit = missing.agg(F.max("d").alias("most"))
    beyond = far.crossJoin(F.broadcast(limit)).where("d > most")
    return missing.select(F.lit("close, no result").alias("kind"), "p_id", "q_id").unionByName(beyond.select(F.lit("result, farther").alias("kind"), "p_id", "q_id"))


#: Places of a bin of the join on a line.
BIN_PLACES = 20_000


def overlap_join_1d(p: DataFrame, q: DataFrame, lo: float, hi: float, bin_places: int = BIN_PLACES) -> DataFrame:
    """(p_id, q_id) of points (id, v) on a line whose intervals between the midpoints share more than an end.

    Intervals are dealt to the bins they touch, and a pair is reported by the bin of its common part's start. The bins end
    at quantiles of both sides' distinct values, so that each has about ``bin_places`` of them however they are spread.
    The join is over places; the rows of a place, be they many, follow by its value.
    """
    from ..plans.diagram import materialise

    values = [materialise(df.select("v").where(F.col("v").between(lo, hi)).distinct()) for df in (p, q)]
    both = values[0].unionByName(values[1])
    count = max(1, -(-both.count() // bin_places))
    parts = [k / count for k in range(1, count)]
    ends = sorted({float(x) for x in both.approxQuantile("v", parts, 0.1 / count)} - {float(lo), float(hi)}) if parts else []
    from pyspark.ml.feature import Bucketizer

    def binned(df: DataFrame, column: str, out: str) -> DataFrame:
        if not ends:
            return df.withColumn(out, F.lit(0))
        return Bucketizer(splits=[float("-inf"), *ends, float("inf")], inputCol=column, outputCol=out).transform(df).withColumn(out, F.col(out).cast("int"))

    def intervals(places: DataFrame, name: str) -> DataFrame:
        # neighbours are looked up inside a bin, and across bins by the bins' ends
        places = binned(places, "v", "own")
        ends = places.groupBy("own").agg(F.min("v").alias("least"), F.max("v").alias("most"))
        over = Window.orderBy("own")
        ends = ends.select("own", F.lag("most").over(over).alias("before"), F.lead("least").over(over).alias("after"))
        w = Window.partitionBy("own").orderBy("v")
        out = places.join(F.broadcast(ends), "own").select(
            F.col("v").alias(f"{name}v"),
            F.coalesce((F.coalesce(F.lag("v").over(w), F.col("before")) + F.col("v")) / 2, F.lit(float(lo))).alias(f"{name}a"),
            F.coalesce((F.coalesce(F.lead("v").over(w), F.col("after")) + F.col("v")) / 2, F.lit(float(hi))).alias(f"{name}b"),
        )
        out = binned(binned(out, f"{name}a", f"{name}i"), f"{name}b", f"{name}j")
        return out.select(f"{name}v", f"{name}a", f"{name}b", f"{name}i", F.explode(F.sequence(f"{name}i", f"{name}j")).alias("bin"))

    # a common part begins where the later of the two intervals does
    joined = intervals(values[0], "p").join(intervals(values[1], "q"), "bin").where((F.greatest("pa", "qa") < F.least("pb", "qb")) & (F.greatest("pi", "qi") == F.col("bin")))
    rows = [df.select(F.col("v").alias(f"{n}v"), F.col("id").alias(f"{n}_id")) for df, n in ((p, "p"), (q, "q"))]
    return joined.select("pv", "qv").join(rows[0], "pv").join(rows[1], "qv").select("p_id", "q_id")


def overlap_join_multi(sets: list[PointSet]) -> DataFrame:
    """(id_0, id_1, ..., area): tuples of points, one of each set, whose territories share a place. A fold: the regions
    found so far take the place of Q's cells in the next lazy join, where a tile's regions are dealt to several tasks."""
    from ..plans.diagram import materialise
    from .join import lazy_join, middles, overlap_join

    done = overlap_join(sets[0], sets[1], "lazy", what="regions", distinct_places=True).select(F.col("p_id").alias("id_0"), F.col("q_id").alias("id_1"), "poly", "area")
    for k, s in enumerate(sets[2:], 2):
        done = materialise(done.withColumn("id", F.monotonically_increasing_id()))
        tiles = plan(s.sites, s.box)
        more = lazy_join(s.sites, done.select("id", "poly"), tiles, "regions", sites_q=middles(done))
        done = done.drop("poly", "area").join(more.select(F.col("q_id").alias("id"), F.col("p_id").alias(f"id_{k}"), "poly", "area"), "id").drop("id")
    return done.drop("poly")
