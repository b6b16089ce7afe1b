"""The join's strategies against brute force, on ordinary and degenerate sets."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from terrajoin import fixtures
from terrajoin.functions import kernel as K
from terrajoin.operators import neighbours as N
from terrajoin.operators.join import overlap_join
from terrajoin.plans.diagram import as_structs, diagram, materialise
from terrajoin.points import BOX, PointSet
from terrajoin.streaming import probe as S
from tests.test_geometry import HUNDRED, PAIRS, P, Q


def point_set(spark, xy, box=HUNDRED, ids=None):
    rows = [(int(i), float(x), float(y)) for i, (x, y) in zip(ids if ids is not None else range(1, len(xy) + 1), xy, strict=True)]
    return PointSet(spark.createDataFrame(rows, "id long, x double, y double"), box=box)


def pairs(df):
    return sorted(tuple(r) for r in df.select("p_id", "q_id").collect())


def brute(p, q, box):
    (pp, ps), (qp, qs) = K.cells(p, p, box), K.cells(q, q, box)
    i, j = np.divmod(np.arange(len(p) * len(q)), len(q))
    ok = K.meets(pp[i], ps[i], qp[j], qs[j], 1e-12 * box[2])
    return sorted(zip((i[ok] + 1).tolist(), (j[ok] + 1).tolist(), strict=True))


@pytest.mark.parametrize("method", ["brute", "full", "partial", "lazy"])
def test_worked_example(spark, method):
    got = pairs(overlap_join(point_set(spark, P), point_set(spark, Q), method))
    assert set(got) == PAIRS and len(got) == 10


@pytest.mark.parametrize("method", ["full", "partial", "lazy"])
@pytest.mark.parametrize("tile_points", [5, 1000])
def test_skewed_sets(spark, method, tile_points):
    rng = np.random.default_rng(5)
    p = np.vstack([rng.random((25, 2)) * 1000, rng.normal(50, 2, (120, 2)), [[990.0, 5.0]]])
    q = np.vstack([rng.random((40, 2)) * 1000, rng.normal(700, 3, (80, 2))])
    box = (0.0, 0.0, 1000.0, 1000.0)
    assert pairs(overlap_join(point_set(spark, p, box), point_set(spark, q, box), method, tile_points=tile_points)) == brute(p, q, box)


def test_crowded_q_beside_sparse_p(spark):
    """All of Q in one tile of P: its probes go to several tasks, and a tile's margin holds no dense neighbour."""
    rng = np.random.default_rng(8)
    p, q = rng.random((6, 2)) * 1000, np.vstack([rng.normal(400, 1, (300, 2)), [[10.0, 990.0]]])
    box = (0.0, 0.0, 1000.0, 1000.0)
    got = pairs(overlap_join(point_set(spark, p, box), point_set(spark, q, box), "lazy", tile_points=5))
    assert got == brute(p, q, box)


@pytest.mark.parametrize("method", ["full", "lazy"])
def test_degenerate_sets(spark, method):
    line = np.array([(10.0 * k, 50.0) for k in range(1, 10)])
    grid = np.array([(20.0 * i, 20.0 * j) for i in range(1, 5) for j in range(1, 5)])
    one = np.array([(30.0, 30.0)])
    border = np.array([(0.0, 0.0), (100.0, 100.0), (0.0, 100.0), (50.0, 0.0)])
    for p, q in ((line, grid), (grid, line), (one, grid), (one, one), (border, line)):
        assert pairs(overlap_join(point_set(spark, p), point_set(spark, q), method)) == brute(p, q, HUNDRED)
    empty = point_set(spark, np.empty((0, 2)))
    assert pairs(overlap_join(empty, point_set(spark, grid), method)) == [] == pairs(overlap_join(point_set(spark, grid), empty, method))


def test_shared_places_and_nulls(spark):
    p = spark.createDataFrame([(1, 10.0, 10.0), (2, 10.0, 10.0), (3, 90.0, 90.0), (4, None, 5.0), (None, 1.0, 1.0), (5, float("nan"), 1.0), (6, 500.0, 1.0)], "id long, x double, y double")
    q = point_set(spark, [(50.0, 50.0)])
    s = PointSet(p, box=HUNDRED)
    assert pairs(overlap_join(s, q)) == [(1, 1), (2, 1), (3, 1)]
    assert pairs(overlap_join(s, q, duplicates="strict")) == [(3, 1)]
    with pytest.raises(Exception, match="share a place"):
        overlap_join(s, q, duplicates="error").collect()
    with pytest.raises(Exception, match="no finite coordinates"):
        PointSet(p, box=HUNDRED, on_null="error").sites.collect()


def test_targets_are_no_filter_of_the_sites(spark):
    rng = np.random.default_rng(6)
    p, q = rng.random((30, 2)) * 100, rng.random((30, 2)) * 100
    some = spark.range(1, 11).select("id")
    full = brute(p, q, HUNDRED)
    got = pairs(overlap_join(point_set(spark, p), point_set(spark, q), targets_p=some, targets_q=some))
    assert got == [x for x in full if x[0] <= 10 and x[1] <= 10]
    early = pairs(overlap_join(point_set(spark, p[:10]), point_set(spark, q[:10])))
    assert early != got


def test_symmetry_and_motion(spark):
    rng = np.random.default_rng(7)
    p, q = rng.random((40, 2)) * 100, rng.random((50, 2)) * 100
    base = pairs(overlap_join(point_set(spark, p), point_set(spark, q)))
    assert sorted((b, a) for a, b in pairs(overlap_join(point_set(spark, q), point_set(spark, p)))) == base
    turned = lambda s: np.stack([100 - s[:, 1], s[:, 0]], axis=1)
    assert pairs(overlap_join(point_set(spark, turned(p)), point_set(spark, turned(q)))) == base
    assert pairs(overlap_join(point_set(spark, p * 7, (0.0, 0.0, 700.0, 700.0)), point_set(spark, q * 7, (0.0, 0.0, 700.0, 700.0)))) == base


def test_regions_and_variants(spark, sf):
    p, q = fixtures.points(spark, sf, "U-supp"), fixtures.points(spark, sf, "U-cust")
    base = pairs(overlap_join(p, q, "full"))
    assert len(base) == 228
    assert {a for a, _ in base} == set(range(10)) and {b for _, b in base} == set(range(150))
    r = overlap_join(p, q, what="regions")
    assert pairs(r) == base and abs(r.agg(F.sum("area")).first()[0] / (BOX[2] * BOX[3]) - 1) < 1e-9
    assert pairs(overlap_join(p, q, refine="cell")) == base
    cells = materialise(diagram(q, tile_points=20))
    assert cells.where("not exact").count() == 0
    public = as_structs(cells)
    assert public.columns == ["id", "x", "y", "poly", "mbr", "reach", "exact"] and public.count() == 150
    assert pairs(overlap_join(p, q, cells_p=diagram(p), cells_q=cells)) == base


def test_progressive_pairs_and_late_rows(spark, sf, tmp_path):
    from terrajoin.operators.probe import ProgressLog, overlap_iter

    p, q = fixtures.points(spark, sf, "U-supp"), fixtures.points(spark, sf, "U-cust")
    it = overlap_iter(p, q, tile_points=10)
    first = next(it)
    assert len({first, *it}) == 228
    ev = spark.read.parquet(f"{sf}/events.parquet")
    half = ev.agg(F.expr("percentile_approx(unix_micros(cast(ts as timestamp)), 0.5)")).first()[0]
    late = F.unix_micros(F.col("ts").cast("timestamp")) < half
    ev.where(~late).coalesce(1).write.parquet(f"{tmp_path}/ev")
    log = ProgressLog()
    spark.streams.addListener(log)
    try:
        for part in (None, ev.where(late).coalesce(1)):
            if part is not None:
                part.write.mode("append").parquet(f"{tmp_path}/ev")
            S.session_counts(S.replay(spark, f"{tmp_path}/ev")).writeStream.format("noop").option("checkpointLocation", f"{tmp_path}/c").trigger(availableNow=True).start().awaitTermination()
        import time

        for _ in range(50):
            if sum(b[3] for b in log.batches):
                break
            time.sleep(0.2)
    finally:
        spark.streams.removeListener(log)
    assert sum(b[2] for b in log.batches) == ev.count() and sum(b[3] for b in log.batches) > 0


def test_multi(spark, sf):
    s = [fixtures.points(spark, sf, c) for c in ("U-supp", "U-cust", "U-part")]
    got = N.overlap_join_multi(s)
    assert abs(got.agg(F.sum("area")).first()[0] / (BOX[2] * BOX[3]) - 1) < 1e-9
    two = pairs(overlap_join(s[0], s[2]))
    assert sorted({(r[0], r[1]) for r in got.select("id_0", "id_2").collect()}) == two


def test_nearest_neighbours_far_away(spark):
    p = point_set(spark, [(1.0, 1.0), (2.0, 1.0), (1.0, 2.0), (2.0, 2.0)])
    places = point_set(spark, [(99.0, 99.0), (1.4, 1.0), (50.0, 0.0)])
    got = {r[0]: r[1] for r in N.all_nn(places, p, tile_points=1).select("l_id", "p_id").collect()}
    assert got == {1: 4, 2: 1, 3: 2}
    assert [r["p_id"] for r in N.nearest(p, 1.0, 1.0, 2).collect()] == [1, 2]
    assert N.distance_join(p, places, 0.5).count() == 1 and N.closest_pairs(p, places, 3).count() == 3


def test_updates(spark, sf):
    sites = fixtures.points(spark, sf, "U-part").sites
    old = materialise(diagram(sites.where("id >= 20"), box=BOX))
    new, now = S.apply_updates(old, sites.where("id >= 20"), sites.where("id < 20"), sites.where("id % 9 = 4 and id >= 20").select("id"))
    want = diagram(sites.where("not (id % 9 = 4 and id >= 20)"), box=BOX)
    area = lambda df: {r[0]: K.area(*K.padded([r[1]]))[0] for r in df.select("id", "poly").collect()}
    a, b = area(new), area(want)
    assert a.keys() == b.keys() and all(abs(a[k] - b[k]) < 1e-3 for k in b)


def test_streamed_windows_equal_the_batch(spark, sf, tmp_path):
    ev = spark.read.parquet(f"{sf}/events.parquet")
    micros = F.unix_micros(F.col("ts").cast("timestamp"))
    cuts = [-1, *ev.select(F.percentile_approx(micros, [0.25, 0.5, 0.75])).first()[0], 1 << 62]
    for low, high in zip(cuts, cuts[1:], strict=False):  # one file after another, so that none comes late
        ev.where((micros > low) & (micros <= high)).coalesce(1).write.mode("append").parquet(f"{tmp_path}/ev")
    q = S.windowed_overlap(S.replay(spark, f"{tmp_path}/ev"), "signup", "purchase").writeStream.format("memory").queryName("win").option("checkpointLocation", f"{tmp_path}/c").trigger(availableNow=True).start()
    q.awaitTermination()
    batch = S.windowed_overlap(ev, "signup", "purchase")
    got, want = spark.table("win"), materialise(batch)
    assert got.exceptAll(want).count() == 0
    last = want.agg(F.max("window_start")).first()[0]
    assert want.where(F.col("window_start") < last).exceptAll(got).count() == 0


@pytest.mark.parametrize("tile_points", [20, 100])
def test_lazy_join_of_few_large_cells(spark, tile_points):
    """Cells that cover many tiles are probed in pieces, which gives the same pairs as brute force."""
    import random

    rng = random.Random(3)
    p = PointSet(spark.createDataFrame([(i, float(rng.randrange(1000003)), float(rng.randrange(1000003))) for i in range(400)], "id long, x double, y double"))
    q = PointSet(spark.createDataFrame([(i, float(rng.randrange(1000003)), float(rng.randrange(1000003))) for i in range(5)], "id long, x double, y double"))
    want = {tuple(r) for r in overlap_join(p, q, "brute").collect()}
    got = [tuple(r) for r in overlap_join(p, q, "lazy", tile_points=tile_points).collect()]
    assert len(got) == len(set(got)) and set(got) == want
    assert {tuple(r) for r in overlap_join(q, p, "lazy", tile_points=tile_points).collect()} == {(b, a) for a, b in want}


@pytest.mark.parametrize("bin_places", [3, 1000])
def test_join_on_a_line_with_many_rows_of_one_value(spark, bin_places):
    rng = np.random.default_rng(3)
    a = [(i, float(round(rng.exponential(5), 1))) for i in range(60)] + [(1000 + i, 1.5) for i in range(40)]
    b = [(i, float(round(rng.exponential(20), 1))) for i in range(30)]

    def intervals(rows):
        v = sorted({y for _, y in rows})
        ends = {y: ((v[k - 1] + y) / 2 if k else 0, (v[k + 1] + y) / 2 if k + 1 < len(v) else 100) for k, y in enumerate(v)}
        return [(i, *ends[y]) for i, y in rows]

    want = sorted((i, j) for i, a0, a1 in intervals(a) for j, b0, b1 in intervals(b) if max(a0, b0) < min(a1, b1))
    p, q = (spark.createDataFrame(x, "id long, v double") for x in (a, b))
    assert sorted(map(tuple, N.overlap_join_1d(p, q, 0, 100, bin_places).collect())) == want
    assert N.overlap_join_1d(p, q.limit(0), 0, 100, bin_places).count() == 0


def test_brute_join_of_thousands(spark):
    """All sites in every task: the column expressions that sorted all sites for each cell took minutes for so many."""
    import time

    rng = np.random.default_rng(12)
    p, q = rng.random((1500, 2)) * 100, np.vstack([rng.random((1500, 2)) * 100, rng.normal(20, 0.1, (1000, 2))])
    began = time.time()
    got = pairs(overlap_join(point_set(spark, p), point_set(spark, q), "brute"))
    assert time.time() - began < 60
    assert got == pairs(overlap_join(point_set(spark, p), point_set(spark, q), "full"))
    assert overlap_join(point_set(spark, p), point_set(spark, q), "brute", "regions").selectExpr("abs(sum(area) - 10000) < 1e-3").first()[0]
