"""The territory-overlap join: pairs of points whose cells share a place.

``full`` stores both diagrams, ``partial`` stores P's and streams Q's cells into the probe, ``lazy`` stores none: each
Q cell finds the few sites of P that can be nearest somewhere in it, and is cut by their bisectors. ``brute`` holds
all sites in every task, which deals out neither set by place; it is the reference for small sets.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import columns as C
from ..functions import kernel as K
from ..plans.diagram import MARGIN, coarse_sample, diagram, lists, materialise, points_of, polygons, spread
from ..plans.tiles import TILE_POINTS, Tiles, plan
from ..points import PointSet, collapse_duplicates

#: Depth, as a part of the box's side, below which an overlap is mere contact.
DEPTH = 1e-12
OUT = {"pairs": "p_id long, q_id long", "regions": "p_id long, q_id long, poly array<double>, area double"}


def _result(p_ids, q_ids, poly=None, size=None, what="pairs"):
    columns = [pa.array(p_ids, pa.int64()), pa.array(q_ids, pa.int64())]
    if what == "regions":
        columns += [lists(poly, size), pa.array(K.area(poly, size))]
    return pa.table(columns, names=["p_id", "q_id", "poly", "area"][: len(columns)])


def cover(cells: DataFrame, tiles: Tiles) -> DataFrame:
    """(tile, id, poly) for every tile that a cell's bounding box touches."""

    def run(batches):
        for batch in batches:
            poly, size = polygons(batch.column("poly"))
            row, tile = tiles.route(K.bounds(poly, size))
            yield pa.RecordBatch.from_arrays([pa.array(tile), batch.column("id").take(pa.array(row)), batch.column("poly").take(pa.array(row))], names=["tile", "id", "poly"])

    return cells.select("id", "poly").where(F.size("poly") > 5).mapInArrow(run, "tile long, id long, poly array<double>")


def tile_join(cells_p: DataFrame, cells_q: DataFrame, tiles: Tiles, what: str = "pairs") -> DataFrame:
    """Pairs of stored cells that overlap: an equi-join on tiles. A pair that meets in several tiles is reported by the
    one that holds the low corner of the two bounding boxes' intersection, so nothing has to be made distinct."""
    tiny = DEPTH * (tiles.box[2] - tiles.box[0])

    def run(key, left, right):
        if not left.num_rows or not right.num_rows:
            return _result([], [], np.zeros((0, 12, 2)), np.zeros(0, np.int64), what)
        (pp, ps), (qp, qs) = polygons(left.column("poly")), polygons(right.column("poly"))
        a, b = K.bounds(pp, ps), K.bounds(qp, qs)
        found_i, found_j = [], []
        for at in range(0, len(a), 1024):
            x = a[at : at + 1024, None]
            i, j = np.nonzero((x[:, :, 0] < b[None, :, 2]) & (b[None, :, 0] < x[:, :, 2]) & (x[:, :, 1] < b[None, :, 3]) & (b[None, :, 1] < x[:, :, 3]))
            found_i.append(i + at)
            found_j.append(j)
        i, j = np.concatenate(found_i), np.concatenate(found_j)
        low = np.maximum(a[i, :2], b[j, :2])
        here = tiles.home(low) == key[0].as_py()
        i, j = i[here], j[here]
        ok = K.meets(pp[i], ps[i], qp[j], qs[j], tiny)
        i, j = i[ok], j[ok]
        poly, size = K.intersect(pp[i], ps[i], qp[j], qs[j]) if what == "regions" else (None, None)
        return _result(left.column("id").to_numpy()[i], right.column("id").to_numpy()[j], poly, size, what)

    return cover(cells_p, tiles).groupBy("tile").cogroup(cover(cells_q, tiles).groupBy("tile")).applyInArrow(run, OUT[what])


# --- lazy ------------------------------------------------------------------------------------------------------


def conditional_filter(poly: np.ndarray, size: np.ndarray, sites: np.ndarray, witness: np.ndarray) -> list[np.ndarray]:
    """For each polygon the sites that no witness keeps out of all of it.

    A witness keeps a site out if it is at least as near to every corner. Witnesses are the sites nearest to the
    polygon's middle and corners; the result holds all partners.
    """
    out = []
    for k in range(len(poly)):
        t = poly[k, : size[k]]
        r = np.hypot(*(t - witness[k]).T)
        d = np.hypot(sites[:, None, 0] - t[None, :, 0], sites[:, None, 1] - t[None, :, 1])
        near = np.flatnonzero((d < r[None, :]).any(axis=1) | (sites == witness[k]).all(axis=1))
        w = np.unique(d[near].argmin(axis=0)) if len(near) else near
        keep = np.ones(len(near), bool)
        for j in w:
            keep &= (d[near] < d[near[j]][None, :]).any(axis=1) | (near == near[j])
        out.append(near[keep])
    return out


#: Polygons that a task answers at once.
PROBES = 512
#: Other candidates that cut a part first, the nearest ones; few parts need more.
FIRST_CUTS = 16


def nearest_first(sites: np.ndarray, candidates: list[np.ndarray], most: int | None) -> np.ndarray:
    """For each candidate of each polygon the other candidates by distance, ``most`` at most (-1: none left)."""
    rows = []
    for c in candidates:
        width = len(c) - 1 if most is None else min(most, len(c) - 1)
        for at in range(0, len(c), 256):
            d = ((sites[c[at : at + 256], None] - sites[None, c]) ** 2).sum(axis=2)
            d[np.arange(len(d)), at + np.arange(len(d))] = np.inf
            k = np.argpartition(d, width - 1, axis=1)[:, :width] if 0 < width < len(c) - 1 else np.broadcast_to(np.arange(len(c)), d.shape)
            order = np.take_along_axis(k, np.argsort(np.take_along_axis(d, k, 1), axis=1, kind="stable"), 1)[:, :width]
            rows.append(c[order])
    size = max((r.shape[1] for r in rows), default=0)
    return np.concatenate([np.pad(r, ((0, 0), (0, size - r.shape[1])), constant_values=-1) for r in rows]) if rows else np.zeros((0, 0), np.int64)


def cut_by_others(p, s, sites, own, others):
    """Polygons cut by the bisectors between their own site and others, the nearest first. Once the next one's bisector
    lies beyond all corners, no later one can cut. Also tells which rows have come to that point."""
    done = np.zeros(len(p), bool)
    for k in range(others.shape[1]):
        row = np.flatnonzero((others[:, k] >= 0) & (s > 0) & ~done)
        if not len(row):
            break
        v = np.arange(p.shape[1])[None, :] < s[row][:, None]
        reach = np.where(v, ((p[row] - sites[own[row]][:, None]) ** 2).sum(axis=2), 0.0).max(axis=1)
        gap = ((sites[own[row]] - sites[others[row, k]]) ** 2).sum(axis=1)
        over = gap > 4 * reach * (1 + 1e-9)
        done[row[over]] = True
        row = row[~over]
        if not len(row):
            continue
        cp, cs = K.clip(p[row], s[row], *K.bisector(sites[own[row]], sites[others[row, k]]))
        if cp.shape[1] > p.shape[1]:
            p = np.concatenate([p, np.zeros((len(p), cp.shape[1] - p.shape[1], 2))], axis=1)
        p[row, : cp.shape[1]], s[row] = cp, cs
    return p, s, done | (s == 0)


def refine_by_clipping(poly, size, sites, candidates):
    """(polygon, site, region, corners) of the parts of each polygon in which a candidate is nearest. Within a polygon
    only candidates can be nearest, so cutting by their bisectors gives the exact part of the exact cell."""
    owner = np.repeat(np.arange(len(poly)), [len(c) for c in candidates])
    mine = np.concatenate(candidates) if len(owner) else np.zeros(0, np.int64)
    others = nearest_first(sites, candidates, FIRST_CUTS)
    p, s, done = cut_by_others(poly[owner].copy(), size[owner].copy(), sites, mine, others)
    count = np.array([len(c) for c in candidates], np.int64)
    left = np.flatnonzero(~done & (count[owner] - 1 > FIRST_CUTS))
    for k in np.unique(owner[left]):
        rows = left[owner[left] == k]
        rest = mine[owner == k]
        d = ((sites[mine[rows], None] - sites[None, rest]) ** 2).sum(axis=2)
        order = np.argsort(d, axis=1, kind="stable")[:, 1 + FIRST_CUTS :]
        cp, cs, _ = cut_by_others(p[rows], s[rows], sites, mine[rows], rest[order])
        if cp.shape[1] > p.shape[1]:
            p = np.concatenate([p, np.zeros((len(p), cp.shape[1] - p.shape[1], 2))], axis=1)
        p[rows, : cp.shape[1]], s[rows] = cp, cs
    return owner, mine, p, s


def _real(poly: np.ndarray, size: np.ndarray, tiny: float) -> np.ndarray:
    """Regions that are more than contact: their area isn't below the depth times their length."""
    b = K.bounds(poly, size)
    return (size > 2) & (K.area(poly, size) > tiny * np.where(size > 2, np.maximum(b[:, 2] - b[:, 0], b[:, 3] - b[:, 1]), 0))


def crowded(sites_q: DataFrame, tiles: Tiles, most: int) -> dict[int, int]:
    """Tiles in which far more Q sites lie than a task should get, and into how many parts their probes are dealt. At
    most one in ``most`` of Q's rows gives an entry, so the bound of the tiles holds for this too."""

    def home(batches):
        for batch in batches:
            yield pa.RecordBatch.from_arrays([pa.array(tiles.home(points_of(batch)))], names=["tile"])

    counts = sites_q.select("x", "y").mapInArrow(home, "tile long").groupBy("tile").count().where(F.col("count") > most)
    return {r[0]: -(-r[1] // most) for r in counts.collect()}


def middles(cells: DataFrame) -> DataFrame:
    """(x, y): the places by which polygons go to tiles."""

    def run(batches):
        for batch in batches:
            at = K.centroid(*polygons(batch.column("poly")))
            yield pa.RecordBatch.from_arrays([pa.array(at[:, 0]), pa.array(at[:, 1])], names=["x", "y"])

    return cells.select("poly").where(F.size("poly") > 5).mapInArrow(run, "x double, y double")


def lazy_join(sites_p: DataFrame, cells_q: DataFrame, tiles: Tiles, what: str = "pairs", margin: float = MARGIN, sites_q: DataFrame | None = None, most: int = 8 * TILE_POINTS) -> DataFrame:
    """Q cells probe P's sites. A Q cell goes to the tile of its middle; where the sites that could matter lie in the
    widened tile, it is answered there, the others fetch sites from all tiles that their discs touch, which each give
    only those that no other site of theirs keeps out. Discs go through the nearest site of the tile or of a coarse sample
    of P, so that they stay small where the tile is empty. Where Q is
    crowded (told from ``sites_q``), a tile's probes are dealt to several tasks, each with the tile's sites of P."""
    tiny = DEPTH * (tiles.box[2] - tiles.box[0])
    box = tiles.box
    parts = crowded(sites_q, tiles, most) if sites_q is not None else {}
    sample = coarse_sample(sites_p, box)

    def nearest_of(at, sites):
        if not len(sites):
            return np.full((len(at), 2), np.nan)
        return sites[np.concatenate([np.zeros(0, np.int64), *(((at[k : k + 256, None] - sites[None]) ** 2).sum(axis=2).argmin(axis=1) for k in range(0, len(at), 256))])]

    def probe(batches):
        for batch in batches:
            poly, size = polygons(batch.column("poly"))
            tile = tiles.home(K.centroid(poly, size))
            part = batch.column("id").to_numpy() % np.array([parts.get(t, 1) for t in tile.tolist()], np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(tile), pa.array(part), batch.column("id"), batch.column("poly")], names=["tile", "part", "id", "poly"])

    def deal(batches):
        for batch in batches:
            n = np.array([parts.get(t, 1) for t in batch.column("tile").to_pylist()], np.int64)
            row = np.repeat(np.arange(len(n)), n)
            part = np.arange(len(row)) - np.repeat(np.cumsum(n) - n, n)
            yield pa.RecordBatch.from_arrays([pa.array(part), *(batch.column(c).take(pa.array(row)) for c in ("tile", "id", "x", "y"))], names=["part", "tile", "id", "x", "y"])

    def answer(poly, size, ids, sites, site_ids, witness):
        owner, mine, p, s = refine_by_clipping(poly, size, sites, conditional_filter(poly, size, sites, witness))
        ok = _real(p, s, tiny) if len(owner) else np.zeros(0, bool)
        return site_ids[mine[ok]], ids[owner[ok]], p[ok], s[ok]

    def answers(poly, size, ids, sites, site_ids, witness):
        for at in range(0, len(poly), PROBES):
            some = slice(at, at + PROBES)
            yield table(*answer(poly[some], size[some], ids[some], sites, site_ids, witness[some]))

    ddl = OUT[what] + ", t array<double>, wx double, wy double"

    def table(p_ids, q_ids, poly, size, t=None, w=None):
        got = _result(p_ids, q_ids, poly, size, what)
        n = len(q_ids)
        return got.append_column("t", t if t is not None else pa.nulls(n, pa.list_(pa.float64()))).append_column("wx", pa.array(w[:, 0]) if w is not None else pa.nulls(n, pa.float64())).append_column("wy", pa.array(w[:, 1]) if w is not None else pa.nulls(n, pa.float64()))

    def run(key, left, right):
        if not right.num_rows:
            return table([], [], np.zeros((0, 12, 2)), np.zeros(0, np.int64))
        poly, size = polygons(right.column("poly"))
        ids = right.column("id").to_numpy()
        sites = np.stack([left.column("x").to_numpy(), left.column("y").to_numpy()], axis=1)
        middle = K.centroid(poly, size)
        w, other = nearest_of(middle, sites), nearest_of(middle, sample)
        gap = ((w - middle) ** 2).sum(axis=1)
        w = np.where((np.isnan(gap) | (((other - middle) ** 2).sum(axis=1) < gap))[:, None], other, w)
        area = tiles.tile_box(int(key[0].as_py()), margin)
        v = np.arange(poly.shape[1])[None, :] < size[:, None]
        r = np.hypot(poly[:, :, 0] - w[:, None, 0], poly[:, :, 1] - w[:, None, 1])
        ok = np.full(len(poly), len(sites) > 0)
        for axis in (0, 1):
            if area[axis] > box[axis]:
                ok &= np.where(v, poly[:, :, axis] - r, np.inf).min(axis=1) >= area[axis]
            if area[axis + 2] < box[axis + 2]:
                ok &= np.where(v, poly[:, :, axis] + r, -np.inf).max(axis=1) <= area[axis + 2]
        done = answers(poly[ok], size[ok], ids[ok], sites, left.column("id").to_numpy(), w[ok])
        late = ~ok
        rest = table([None] * int(late.sum()), ids[late], np.zeros((int(late.sum()), 12, 2)), np.zeros(int(late.sum()), np.int64), lists(poly[late], size[late]), w[late])
        return pa.concat_tables([*(d.cast(rest.schema) for d in done), rest])

    near = spread(sites_p, tiles, margin).select("tile", "id", "x", "y").mapInArrow(deal, "part long, tile long, id long, x double, y double")
    asked = cells_q.select("id", "poly").where(F.size("poly") > 5).mapInArrow(probe, "tile long, part long, id long, poly array<double>")
    first = materialise(near.groupBy("tile", "part").cogroup(asked.groupBy("tile", "part")).applyInArrow(run, ddl))
    names = ["p_id", "q_id", "poly", "area"][: 4 if what == "regions" else 2]
    done = first.where("t is null").select(*names)

    def ask(batches):
        for batch in batches:
            poly, size = polygons(batch.column("t"))
            w = np.stack([batch.column("wx").to_numpy(zero_copy_only=False), batch.column("wy").to_numpy(zero_copy_only=False)], axis=1)
            w = np.where(np.isnan(w), 4e6, w)  # no site seen yet: all tiles may matter
            v = np.arange(poly.shape[1])[None, :] < size[:, None]
            r = np.hypot(poly[:, :, 0] - w[:, None, 0], poly[:, :, 1] - w[:, None, 1])
            discs = np.stack([np.where(v, poly[:, :, a] - r, np.inf).min(axis=1) for a in (0, 1)] + [np.where(v, poly[:, :, a] + r, -np.inf).max(axis=1) for a in (0, 1)], axis=1)
            row, tile = tiles.route(discs)
            take = pa.array(row)
            yield pa.RecordBatch.from_arrays([pa.array(tile), batch.column("q_id").take(take), batch.column("t").take(take), pa.array(w[row, 0]), pa.array(w[row, 1])], names=["tile", "q_id", "t", "wx", "wy"])

    def at_home(batches):
        for batch in batches:
            yield pa.RecordBatch.from_arrays([pa.array(tiles.home(points_of(batch))), batch.column("id"), batch.column("x"), batch.column("y")], names=["tile", "id", "x", "y"])

    fetched = pa.schema([("q_id", pa.int64()), ("t", pa.list_(pa.float64())), ("sites", pa.list_(pa.float64())), ("ids", pa.list_(pa.int64()))])

    def fetch(left, right):
        if not left.num_rows:
            return fetched.empty_table()
        xy = np.stack([right.column("x").to_numpy(), right.column("y").to_numpy()], axis=1)
        ids = right.column("id").to_numpy()
        poly, size = polygons(left.column("t"))
        w = np.stack([left.column("wx").to_numpy(), left.column("wy").to_numpy()], axis=1)
        sites, names_ = [], []
        for k in range(len(poly)):
            (hit,) = conditional_filter(poly[k : k + 1], size[k : k + 1], xy, w[k : k + 1])
            sites.append(xy[hit].ravel().tolist())
            names_.append(ids[hit].tolist())
        return pa.table([left.column("q_id"), left.column("t"), pa.array(sites, fetched.field("sites").type), pa.array(names_, fetched.field("ids").type)], schema=fetched)

    def finish(batches):
        for batch in batches:
            poly, size = polygons(batch.column("t"))
            for k in range(len(poly)):
                sites = np.array(batch.column("sites")[k].as_py(), float).reshape(-1, 2)
                if not len(sites):
                    continue
                one = poly[k : k + 1], size[k : k + 1]
                middle = K.centroid(*one)
                w = sites[((sites - middle) ** 2).sum(axis=1).argmin()][None]
                got = answer(*one, batch.column("q_id").to_numpy()[k : k + 1], sites, np.array(batch.column("ids")[k].as_py(), np.int64), w)
                yield from _result(got[0], got[1], got[2], got[3], what).to_batches()

    late = first.where("t is not null").select("q_id", "t", "wx", "wy").mapInArrow(ask, "tile long, q_id long, t array<double>, wx double, wy double")
    homes = sites_p.select("id", "x", "y").mapInArrow(at_home, "tile long, id long, x double, y double")
    got = late.groupBy("tile").cogroup(homes.groupBy("tile")).applyInArrow(fetch, "q_id long, t array<double>, sites array<double>, ids array<long>")
    whole = got.groupBy("q_id", "t").agg(F.flatten(F.collect_list("sites")).alias("sites"), F.flatten(F.collect_list("ids")).alias("ids"))
    return done.unionByName(whole.select("q_id", "t", "sites", "ids").mapInArrow(finish, OUT[what]))


def in_tiles(cells: DataFrame, tiles: Tiles) -> DataFrame:
    """(id, poly): the cells in pieces, one for each tile. A piece needs no more sites than lie about its tile, however
    many the whole cell covers."""

    def run(batches):
        for batch in batches:
            poly, size = polygons(batch.column("poly"))
            row, tile = tiles.route(K.bounds(poly, size))
            p, s = poly[row], size[row]
            sides = np.array([tiles.tile_box(int(t)) for t in tile.tolist()]).reshape(-1, 4)
            one, none = np.ones(len(row)), np.zeros(len(row))
            for a, b, c in ((-one, none, -sides[:, 0]), (none, -one, -sides[:, 1]), (one, none, sides[:, 2]), (none, one, sides[:, 3])):
                p, s = K.clip(p, s, a, b, c)
            ok = s > 2
            yield pa.RecordBatch.from_arrays([batch.column("id").take(pa.array(row[ok])), lists(p[ok], s[ok])], names=["id", "poly"])

    return cells.select("id", "poly").where(F.size("poly") > 5).mapInArrow(run, "id long, poly array<double>")


# --- brute -----------------------------------------------------------------------------------------------------


def brute_join(sites_p: DataFrame, sites_q: DataFrame, box: tuple, what: str = "pairs") -> DataFrame:
    """Every task holds all sites of a set and makes its share of the cells among them, then all cells of P and its share of
    Q's. Tasks are dealt by id, without tiles; within a task, blocks of near points are cut among the sites around, at last
    among all, and only cells whose boxes meet are tested. Memory and shuffle grow with both sets for each task."""
    spark = sites_p.sparkSession
    tasks = min(int(spark.conf.get("spark.sql.shuffle.partitions")), 2 * spark.sparkContext.defaultParallelism)
    tiny = DEPTH * (box[2] - box[0])

    def dealt(rows: DataFrame, to_all: bool) -> DataFrame:
        share = F.pmod(F.xxhash64("id"), F.lit(tasks)).cast("int")
        return rows.withColumn("task", F.explode(F.sequence(F.lit(0), F.lit(tasks - 1)))) if to_all else rows.withColumn("task", share)

    def cut(key, own, group):
        sites, ids = points_of(group.combine_chunks().to_batches()[0]), group.column("id").to_numpy()
        rows = np.flatnonzero(np.isin(ids, own.column("id").to_numpy())) if own.num_rows else np.zeros(0, np.int64)
        if not len(rows):
            return pa.table([pa.array([], pa.int64()), pa.array([], pa.list_(pa.float64()))], names=["id", "poly"])
        poly, size = K.cells_by_blocks(sites, box, rows=rows)
        ok = size > 2
        return pa.table([pa.array(ids[rows[ok]]), lists(poly[ok], size[ok])], names=["id", "poly"])

    def cells(sites: DataFrame) -> DataFrame:
        sites = sites.select("id", "x", "y")
        return materialise(dealt(sites.select("id"), False).groupBy("task").cogroup(dealt(sites, True).groupBy("task")).applyInArrow(cut, "id long, poly array<double>"))

    def test(key, left, right):
        if not left.num_rows or not right.num_rows:
            return _result([], [], np.zeros((0, 12, 2)), np.zeros(0, np.int64), what)
        (pp, ps), (qp, qs) = polygons(left.column("poly")), polygons(right.column("poly"))
        i, j = K.meeting_by_blocks(pp, ps, qp, qs, tiny)
        poly, size = K.intersect(pp[i], ps[i], qp[j], qs[j]) if what == "regions" else (None, None)
        return _result(left.column("id").to_numpy()[i], right.column("id").to_numpy()[j], poly, size, what)

    return dealt(cells(sites_p), True).groupBy("task").cogroup(dealt(cells(sites_q), False).groupBy("task")).applyInArrow(test, OUT[what])


# --- the operator ----------------------------------------------------------------------------------------------


def overlap_join(
    p: PointSet,
    q: PointSet,
    method: str = "lazy",
    what: str = "pairs",
    refine: str = "clip",
    duplicates: str = "share",
    distinct_places: bool = False,
    targets_p: DataFrame | None = None,
    targets_q: DataFrame | None = None,
    cells_p: DataFrame | None = None,
    cells_q: DataFrame | None = None,
    tile_points: int = TILE_POINTS,
) -> DataFrame:
    """(p_id, q_id) of all pairs whose territories overlap, or with ``what='regions'`` their shared region and its area.

    ``targets_p`` and ``targets_q`` (columns ``id``) restrict what is reported; all sites still shape the cells, so such
    a filter must not be put on the sets. ``cells_p`` and ``cells_q`` are stored diagrams; with both, nothing is
    computed but the join. ``distinct_places`` says that no two rows of a set share a place, which saves a shuffle.
    """
    box = p.box
    sites_p, sites_q, members = p.sites, q.sites, None
    if not distinct_places:
        sites_p, members_p = collapse_duplicates(sites_p, duplicates)
        sites_q, members_q = collapse_duplicates(sites_q, duplicates)
        members = members_p, members_q
    if method == "brute":
        out = brute_join(sites_p, sites_q, box, what)
    elif cells_p is not None and cells_q is not None:
        out = tile_join(cells_p, cells_q, plan(cells_p.select("x", "y").unionByName(cells_q.select("x", "y")), box, tile_points), what)
    elif method in ("full", "partial"):
        tiles = plan(sites_p.select("x", "y").unionByName(sites_q.select("x", "y")), box, tile_points)
        cp = cells_p if cells_p is not None else materialise(diagram(sites_p, tile_points=tile_points, box=box))
        cq = diagram(sites_q, tile_points=tile_points, box=box)
        out = tile_join(cp, materialise(cq) if method == "full" else cq, tiles, what)
    elif method == "lazy":
        tiles = plan(sites_p, box, tile_points)
        only = None
        if targets_q is not None:
            only = targets_q.select("id")
            if members is not None:
                only = members[1].join(only, "id", "left_semi").select(F.col("place").alias("id")).distinct()
        cq = cells_q if cells_q is not None else diagram(sites_q, targets=only, tile_points=tile_points, box=box)
        if refine == "cell":
            cq = materialise(cq)
        # a set of fewer cells than P has tiles is probed in pieces; a pair may be met in several
        few = (what == "pairs" or refine == "cell") and sites_q.count() <= tiles.leaves
        out = lazy_join(sites_p, in_tiles(cq, tiles) if few else cq, tiles, what if refine == "clip" else "pairs", sites_q=sites_q, most=8 * tile_points)
        out = out.distinct() if few else out
        if refine == "cell":
            wanted = out.select(F.col("p_id").alias("id")).distinct()
            cp = diagram(sites_p, targets=wanted, tiles=tiles)
            tested = out.join(cp.select(F.col("id").alias("p_id"), C.structs("poly").alias("a")), "p_id").join(cq.select(F.col("id").alias("q_id"), C.structs("poly").alias("b")), "q_id")
            out = tested.where(C.meets("a", "b", DEPTH * (box[2] - box[0]))).select("p_id", "q_id")
    else:
        raise ValueError(f"unknown method {method}")
    if members is not None:
        for side, rows in (("p_id", members[0]), ("q_id", members[1])):
            out = out.join(rows.select(F.col("place").alias(side), F.col("id").alias("__id")), side).drop(side).withColumnRenamed("__id", side)
    for side, wanted in (("p_id", targets_p), ("q_id", targets_q)):
        if wanted is not None:
            out = out.join(wanted.select(F.col("id").alias(side)), side, "left_semi")
    return out.select("p_id", "q_id", *(["poly", "area"] if what == "regions" else []))
