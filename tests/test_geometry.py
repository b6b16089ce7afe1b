"""Kernels, column expressions and their agreement."""

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from terrajoin.functions import columns as C
from terrajoin.functions import kernel as K
from terrajoin.plans.tiles import Tiles, balanced, decode, node_code, plan
from terrajoin.points import BOX

HUNDRED = (0.0, 0.0, 100.0, 100.0)
#: The worked example: coordinates and the pairs that must come out.
P = np.array([(90, 61), (80, 38), (65, 57), (6, 72)], float)
Q = np.array([(80, 61), (73, 91), (19, 31), (37, 72)], float)
PAIRS = {(1, 1), (1, 2), (2, 1), (2, 3), (3, 1), (3, 2), (3, 3), (3, 4), (4, 3), (4, 4)}


def brute_cells(sites, box):
    poly, size = K.box_polygons(box, len(sites))
    for i in range(len(sites)):
        p, s = poly[i : i + 1], size[i : i + 1]
        for o in sites:
            if (o != sites[i]).any():
                p, s = K.clip(p, s, *K.bisector(sites[i : i + 1], o[None]))
        if p.shape[1] > poly.shape[1]:
            poly = np.concatenate([poly, np.zeros((len(poly), p.shape[1] - poly.shape[1], 2))], axis=1)
        poly[i, : p.shape[1]], size[i] = p[0], s[0]
    return poly, size


def test_worked_example():
    (pp, ps), (qp, qs) = K.cells(P, P, HUNDRED), K.cells(Q, Q, HUNDRED)
    got = {(i + 1, j + 1) for i in range(4) for j in range(4) if K.meets(pp[i : i + 1], ps[i : i + 1], qp[j : j + 1], qs[j : j + 1], 1e-9)[0]}
    assert got == PAIRS
    near = np.hypot(*(P[1] - Q[1])), np.hypot(*(P[1] - Q[2]))
    assert near[0] < near[1] and (2, 2) not in got and (2, 3) in got  # nearness decides nothing


@settings(max_examples=60, deadline=None)
@given(st.lists(st.tuples(st.integers(0, 60), st.integers(0, 60)), min_size=1, max_size=40, unique=True))
def test_cells_equal_brute_force_and_fill_the_box(sites):
    sites = np.array(sites, float)
    box = (0.0, 0.0, 60.0, 60.0)
    a, b = K.cells(sites, sites, box, first=4), brute_cells(sites, box)
    assert np.allclose(K.area(*a), K.area(*b), atol=1e-6)
    assert abs(K.area(*a).sum() - 3600) < 1e-5


def test_regions_fill_cells():
    rng = np.random.default_rng(0)
    p, q = rng.random((20, 2)) * 100, rng.random((30, 2)) * 100
    (pp, ps), (qp, qs) = K.cells(p, p, HUNDRED), K.cells(q, q, HUNDRED)
    i, j = np.divmod(np.arange(600), 30)
    r = K.area(*K.intersect(pp[i], ps[i], qp[j], qs[j]))
    assert np.allclose(np.bincount(i, r), K.area(pp, ps)) and np.allclose(np.bincount(j, r), K.area(qp, qs))
    ok = K.meets(pp[i], ps[i], qp[j], qs[j], 1e-9)
    assert (r[ok] > 0).all() and (r[~ok] < 1e-6).all()


def polygon(poly, size):
    return [{"x": float(x), "y": float(y)} for x, y in poly[:size]]


def test_columns_equal_kernel(spark):
    rng = np.random.default_rng(1)
    p, q = rng.random((12, 2)) * 100, rng.random((15, 2)) * 100
    (pp, ps), (qp, qs) = K.cells(p, p, HUNDRED), K.cells(q, q, HUNDRED)
    rows = [(i, j, polygon(pp[i], ps[i]), polygon(qp[j], qs[j])) for i in range(12) for j in range(15)]
    df = spark.createDataFrame(rows, f"i int, j int, a {C.POLYGON}, b {C.POLYGON}")
    got = {(r[0], r[1]): r[2:] for r in df.select("i", "j", C.meets("a", "b", 1e-9), C.area(C.intersect("a", "b")), C.area("a"), C.centroid("a"), C.mbr("b")).collect()}
    i, j = np.divmod(np.arange(180), 15)
    ok, area = K.meets(pp[i], ps[i], qp[j], qs[j], 1e-9), K.area(*K.intersect(pp[i], ps[i], qp[j], qs[j]))
    for k in range(180):
        m, r, a, c, b = got[int(i[k]), int(j[k])]
        assert m == ok[k] and abs(r - area[k]) < 1e-6 and abs(a - K.area(pp[i[k]][None], ps[i[k]][None])[0]) < 1e-6
        assert np.allclose([b.x0, b.y0, b.x1, b.y1], K.bounds(qp[j[k]][None], qs[j[k]][None])[0])
    sites = spark.createDataFrame([(k, float(x), float(y)) for k, (x, y) in enumerate(p)], "id long, x double, y double")
    areas = dict(C.brute_cells(sites, HUNDRED).select("id", C.area("poly")).collect())
    assert np.allclose([areas[k] for k in range(12)], K.area(pp, ps))


def test_dominance_region_by_sampling(spark):
    """A place is in the region of a segment iff it is as near to p as to every sampled place of the segment."""
    rng = np.random.default_rng(2)
    n = 400
    a, b, p, t = (rng.integers(0, 50, (n, 2)).astype(float) for _ in range(4))
    df = spark.createDataFrame([tuple(map(float, r)) for r in np.hstack([a, b, p, t])], "ax double, ay double, bx double, by double, px double, py double, x double, y double")
    got = [tuple(r) for r in df.select(C.in_phi("ax", "ay", "bx", "by", "px", "py", "x", "y"), C.mindist_seg("ax", "ay", "bx", "by", "x", "y")).collect()]
    f = np.linspace(0, 1, 2001)[None, :, None]
    places = a[:, None] + f * (b - a)[:, None]
    least = np.hypot(*(places - t[:, None]).transpose(2, 0, 1)).min(axis=1)
    own = np.hypot(*(p - t).T)
    for (inside, dist), m, o in zip(got, least, own, strict=True):
        assert abs(dist - m) < 0.05
        if abs(o - m) > 0.05:
            assert inside == (o < m)


def test_box_pruning_forms_agree(spark):
    rng = np.random.default_rng(3)
    rows = []
    for _ in range(300):
        x, y = rng.integers(0, 80, 2)
        w, h = rng.integers(1, 20, 2)
        c = rng.integers(0, 100, (3, 2)).astype(float)
        area = (c[1] - c[0])[0] * (c[2] - c[0])[1] - (c[1] - c[0])[1] * (c[2] - c[0])[0]
        if abs(area) < 1:
            continue
        c = c if area > 0 else c[::-1]
        rows.append(((float(x), float(y), float(x + w), float(y + h)), [tuple(map(float, v)) for v in c], *map(float, rng.integers(0, 100, 2))))
    df = spark.createDataFrame(rows, f"box struct<x0:double,y0:double,x1:double,y1:double>, t {C.POLYGON}, px double, py double")
    got = df.select(C.box_pruned("box", "t", "px", "py", "sides"), C.box_pruned("box", "t", "px", "py", "mindist")).collect()
    assert all(a == b for a, b in got) and any(a for a, _ in got)


def test_predicates(spark):
    square = "array(named_struct('x',0D,'y',0D), named_struct('x',4D,'y',0D), named_struct('x',4D,'y',4D), named_struct('x',0D,'y',4D))"
    df = spark.range(1).withColumn("s", F.expr(square)).withColumn("b", F.struct(F.lit(6.0).alias("x0"), F.lit(0.0).alias("y0"), F.lit(8.0).alias("x1"), F.lit(1.0).alias("y1")))
    one = lambda c: df.select(c).first()[0]
    assert one(C.contains("s", F.lit(2.0), F.lit(2.0))) and not one(C.contains("s", F.lit(5.0), F.lit(2.0)))
    assert one(C.mindist_box("b", F.lit(3.0), F.lit(5.0))) == 5.0
    assert one(C.side_sign(*map(F.lit, (0, 0, 4, 4, 1, 3)))) == 1 and one(C.side_sign(*map(F.lit, (0, 0, 4, 4, 2, 2)))) == 0
    assert one(C.dominated(F.lit(20.0), F.lit(2.0), F.lit(2.0), F.lit(2.0), "s")) and not one(C.dominated(F.lit(3.0), F.lit(3.0), F.lit(2.0), F.lit(2.0), "s"))
    assert one(C.may_refine("s", F.lit(2.0), F.lit(2.0), F.lit(5.0), F.lit(2.0))) and not one(C.may_refine("s", F.lit(2.0), F.lit(2.0), F.lit(9.0), F.lit(2.0)))
    assert one(C.may_refine_box("s", F.lit(2.0), F.lit(2.0), "b")) and one(F.size(C.reach_discs("s", F.lit(2.0), F.lit(2.0)))) == 4
    half = C.bisector(F.lit(1.0), F.lit(2.0), F.lit(3.0), F.lit(2.0))
    assert abs(one(C.area(C.clip("s", half))) - 8.0) < 1e-9


@pytest.mark.parametrize("points", [5, 40, 10_000])
def test_tiles(spark, points):
    rng = np.random.default_rng(4)
    xy = np.vstack([rng.random((600, 2)) * BOX[2], rng.normal(3e5, 1e3, (600, 2))])
    tiles = plan(spark.createDataFrame([tuple(map(float, r)) for r in xy], "x double, y double"), BOX, points)
    home = tiles.home(xy)
    _, counts = np.unique(home, return_counts=True)
    assert counts.max() <= points
    row, tile = tiles.route(np.hstack([xy, xy]), 0.1)
    assert {(i, t) for i, t in enumerate(home)} <= set(zip(row.tolist(), tile.tolist(), strict=True))
    for i in range(0, 1200, 97):
        x0, y0, x1, y1 = tiles.tile_box(int(home[i]))
        assert x0 - 1e-6 <= xy[i, 0] <= x1 + 1e-6 and y0 - 1e-6 <= xy[i, 1] <= y1 + 1e-6


def test_tiles_side_by_side_differ_by_one_level():
    deep = np.array([(k, (1 << k) // 3, (1 << k) // 3) for k in range(12)], np.int64)
    tiles = Tiles(BOX, balanced(deep))
    rng = np.random.default_rng(9)
    xy = np.vstack([rng.random((2000, 2)) * BOX[2], np.array([[BOX[2] / 3] * 2]) + rng.normal(0, 3e3, (2000, 2))])
    for t in np.unique(tiles.home(xy)):
        x0, y0, x1, y1 = tiles.tile_box(int(t))
        e = (x1 - x0) * 1e-6
        _, near = tiles.route(np.array([[x0 - e, y0 - e, x1 + e, y1 + e]]))
        assert np.abs((near >> 40) - (t >> 40)).max() <= 1


def test_codes():
    for level, ix, iy in ((0, 0, 0), (3, 5, 7), (16, 65535, 1)):
        assert decode(int(node_code(level, np.array(ix), np.array(iy)))) == (level, ix, iy)
    assert Tiles(BOX, np.empty(0, np.int64)).home(np.array([[1.0, 1.0]]))[0] == 0
