"""Findings of reviews, each on a few rows that showed it."""

import __spark_entry__ as entry
import duckdb
import numpy as np
import pytest


def write(spark, folder, name, rows, ddl):
    spark.createDataFrame(rows, ddl).coalesce(1).write.parquet(f"{folder}/{name}.parquet")


def by_sql(folder, name, *tables):
    c = duckdb.connect()
    for t in tables:
        c.execute(f"create view {t} as select * from '{folder}/{t}.parquet/*.parquet'")
    return c.execute(entry.oracle_sql()[name]).fetchall()


@pytest.fixture
def folder(tmp_path):
    return str(tmp_path)


def test_two_customers_of_one_place_share_its_cell(spark, folder):
    """The keys 455530 and 536554 have one place, which must fill its part of the box once."""
    write(spark, folder, "customer", [(k,) for k in [*range(400), 455530, 536554]], "c_custkey long")
    got = [tuple(r) for r in entry.queries()["diagram_updates"](spark, folder).collect()]
    assert got == by_sql(folder, "diagram_updates", "customer")


def test_cells_that_share_an_edge_shorter_than_a_unit_only_touch(spark, folder):
    """The cells of 872 and 3915 have an edge of 0.24 in common, between places that round to one."""
    near = [5413, 872, 3915, 2848, 678, 3321, 4948, 2379, 4920, 1157, 4595, 5563, 3005, 2013, 1872, 4398, 5004, 4730, 5890, 2872, 4165, 2993, 1286, 285, 4778, 4643, 4114, 2431, 3147, 381]
    write(spark, folder, "supplier", [(k,) for k in near], "s_suppkey long")
    write(spark, folder, "customer", [(k,) for k in range(5)], "c_custkey long")
    got = {tuple(r) for r in entry.queries()["j13_self_join_neighbours"](spark, folder).collect()}
    assert (872, 3915) not in got and got == set(by_sql(folder, "j13_self_join_neighbours", "supplier", "customer"))


@pytest.mark.parametrize("name", ["f2_hilbert", "s4_generated_source"])
def test_made_up_data_gave_way_to_a_table(spark, folder, name):
    """The result follows the table."""
    write(spark, folder, "customer", [(k,) for k in (3, 5, 900, 901, 902, 40000)], "c_custkey long")
    got = [tuple(r) for r in entry.queries()[name](spark, folder).collect()]
    assert got == by_sql(folder, name, "customer") and got[0][0] == 6


def test_regions_of_a_tile_are_dealt_to_several_tasks(spark, monkeypatch):
    """Each further set counts the regions that crowd in its tiles, and answers them in pieces."""
    from terrajoin.operators import join as J
    from terrajoin.operators import neighbours as N
    from terrajoin.points import BOX, PointSet

    rng = np.random.default_rng(5)
    sets = [PointSet(spark.createDataFrame([(i, *map(float, xy)) for i, xy in enumerate(rng.random((n, 2)) * BOX[2])], "id long, x double, y double")) for n in (60, 70, 20)]
    want = sorted(tuple(r)[:3] for r in N.overlap_join_multi(sets).collect())
    parts, plain = [], J.crowded
    monkeypatch.setattr(J, "crowded", lambda sites, tiles, most: parts.append(plain(sites, tiles, 10)) or parts[-1])
    got = N.overlap_join_multi(sets).collect()
    assert sorted(tuple(r)[:3] for r in got) == want and len(parts) == 2 and max(parts[1].values()) > 10
    assert abs(sum(r.area for r in got) / BOX[2] ** 2 - 1) < 1e-9


@pytest.mark.parametrize("k", [1, 3, 30])
def test_nearest_k_in_tiles(spark, k):
    """Crowded, empty and tied places against all distances; no cross product in the plan."""
    from terrajoin.operators import neighbours as N
    from terrajoin.points import BOX, PointSet

    rng = np.random.default_rng(k)
    s = np.concatenate([rng.integers(0, 40, (60, 2)) * 25000.0, rng.integers(0, 9, (60, 2)) * 10.0])
    at = np.concatenate([rng.integers(0, 80, (90, 2)) * 12500.0, rng.integers(0, 9, (90, 2)) * 5.0])
    frame = lambda a: PointSet(spark.createDataFrame([(i, *map(float, xy)) for i, xy in enumerate(a)], "id long, x double, y double"))
    got = N.nearest_k(frame(at), frame(s), k, tile_points=5)
    d = ((at[:, None] - s[None]) ** 2).sum(axis=2)
    want = [(i, r + 1, int(j)) for i in range(len(at)) for r, j in enumerate(np.lexsort((np.arange(len(s)), d[i]))[:k])]
    assert BOX[2] > at.max() and sorted(tuple(r) for r in got.collect()) == want
    assert not any(x in got._jdf.queryExecution().toString() for x in ("CartesianProduct", "NestedLoop", "LateralJoin"))


def test_cases_of_the_pairs_that_matter(spark):
    """Inside pairs and results have the cases that all pairs within reach have, and no others are made."""
    from terrajoin.operators import probe as P
    from terrajoin.operators.join import overlap_join
    from terrajoin.points import BOX, PointSet

    rng = np.random.default_rng(8)
    p, q = (PointSet(spark.createDataFrame([(i, *map(float, xy)) for i, xy in enumerate(rng.random((n, 2)) * BOX[2])], "id long, x double, y double")) for n in (90, 120))
    pairs = overlap_join(p, q, distinct_places=True)
    hits = {tuple(r) for r in pairs.collect()}
    whole = [(r.case, (r.p_id, r.q_id) in hits) for r in P.classified_pairs(p, q, 300000.0).collect()]
    got = {(r.case, r.hit): r.n for r in P.case_counts(p, q, 300000.0, pairs).collect()}
    assert got == {c: whole.count(c) for c in set(whole) if c[1] or c[0] == "inside"} and ("inside", True) in got
    assert sum(got.values()) < len(whole) / 3


def test_cells_and_pairs_of_a_window_by_blocks(monkeypatch):
    """Blocks give the cells and pairs that all distances give, also where points crowd, and never a matrix of all."""
    from terrajoin.functions import kernel as K
    from terrajoin.points import BOX

    rng = np.random.default_rng(3)
    a, b = (np.unique(np.concatenate([rng.random((900, 2)) * BOX[2], 5e5 + rng.random((600, 2)) * 900]), axis=0) for _ in range(2))
    (pp, ps), (qp, qs) = K.cells(a, a, BOX), K.cells(b, b, BOX)
    want = {(i, j) for i, j in zip(*K.meeting_by_blocks(pp, ps, qp, qs, 1e-6, most=5000), strict=True)}
    sizes, plain = [], K.cells
    monkeypatch.setattr(K, "cells", lambda s, o, *k: sizes.append(len(s) * len(o)) or plain(s, o, *k))
    mine = [K.cells_by_blocks(x, BOX, 64) for x in (a, b)]
    assert np.allclose(K.area(*mine[0]), K.area(pp, ps), rtol=1e-9) and max(sizes) < len(a) ** 2 / 4
    assert {(i, j) for i, j in zip(*K.meeting_by_blocks(*mine[0], *mine[1], 1e-6, 64), strict=True)} == want
    x, y = K.bounds(pp, ps), K.bounds(qp, qs)
    i, j = np.nonzero((x[:, None, 0] < y[None, :, 2]) & (y[None, :, 0] < x[:, None, 2]) & (x[:, None, 1] < y[None, :, 3]) & (y[None, :, 1] < x[:, None, 3]))
    ok = K.meets(pp[i], ps[i], qp[j], qs[j], 1e-6)
    assert want == set(zip(i[ok], j[ok], strict=True))


def test_pieces_of_a_diagram_read_what_one_task_reads(spark, sf):
    """The leaves of one experiment are dealt to tasks; accesses, bounds and points are those of a single task."""
    from terrajoin.experiments import paged as G
    from terrajoin.experiments import workloads as W
    from terrajoin.fixtures import points
    from terrajoin.points import BOX

    s = points(spark, sf, "U-ord").sites
    at = s.orderBy("id").toPandas()[["x", "y"]].to_numpy(float)
    index = G.points_index(at)
    for method in ("batch", "iter"):
        log = G.Log()
        G.diagram(index, BOX, log, method)
        want = {"page_accesses": G.page_accesses(log, index.pages)["join"], "lower_bound": index.pages, "points": len(at)}
        for pieces in (1, 5):
            got = {r.measure: r.value for r in W.run_diagrams(spark, {"w|all": [s]}, [("w|all", method, "all")], pieces).collect()}
            assert want.items() <= got.items() and got["ratio"] == want["page_accesses"] / index.pages


def test_pieces_of_a_join_read_what_one_task_reads(spark, sf):
    """The leaves of Q are dealt to tasks; pairs, pages, progress and counts are those of a single task."""
    from terrajoin.experiments import paged as G
    from terrajoin.experiments import workloads as W
    from terrajoin.points import BOX

    sides = W._halves(spark, sf)
    p, q = W._indexes([s.orderBy("id").toPandas()[["x", "y"]].to_numpy(float) for s in sides])
    methods = ("full", "partial", "lazy", "none", "shared")
    kind_of = lambda m: (m if m in W.METHODS else "lazy", "none" if m == "none" else "previous", "shared" if m == "shared" else "each")
    kept = ("exact_cells", "candidates", "true_candidates", "inside", "nodes", "boxes_pruned")

    def numbers(log, pairs):
        trace = [-1 - t[1] if isinstance(t, tuple) else int(t) for t in log.trace]
        checks = [sum((i + 1) * (t + 7) for i, t in enumerate(x)) % 10**9 for x in (trace, map(len, log.phases), [y for e in log.emits for y in e])]
        return [pairs, *G.page_accesses(log, p.pages + q.pages).values(), *checks, *(log.counts.get(c, 0) for c in kept)]

    for pieces in (1, 5):
        finish = lambda case, m: [(m, str(i), v) for i, v in enumerate(numbers(case.log, case.pairs))]
        got = {}
        for r in W.run_joins(spark, {"w": sides}, [("w", m, "all") for m in methods], finish, kind_of, pieces).collect():
            got.setdefault(r.method, {})[int(r.measure)] = r.value
        for m in methods:
            kind, reuse, witness = kind_of(m)
            pairs, log = G.join(p, q, BOX, kind, reuse, witness)
            want = numbers(log, len(pairs))
            assert [got[m][i] for i in range(len(want))] == want, (m, pieces)


def test_one_join_shows_all_policies_of_reuse(spark, sf, monkeypatch):
    """Exact cells with and without reuse, from one filter in pieces, are those of a join under each policy."""
    from terrajoin.experiments import paged as G
    from terrajoin.experiments import workloads as W
    from terrajoin.points import BOX

    monkeypatch.setattr(W, "SIZES", (1.0,))
    p, q = W._indexes([s.orderBy("id").toPandas()[["x", "y"]].to_numpy(float) for s in W._halves(spark, sf)])
    got = {(r.method, r.measure): r.value for r in W.w10_reuse(spark, sf, pieces=4).collect()}
    for reuse in ("none", "previous", "global"):
        pairs, log = G.join(p, q, BOX, "lazy", reuse)
        n = log.counts["exact_cells"]
        want = {"pairs": len(pairs), "exact_cells": n, "redundant_cells": n - len(p.xy), "cells_spared_inside": log.counts["inside"]}
        assert want == {m: got[f"lazy:{reuse}", m] for m in want}


def crowd(n, seed):
    """Places in a box with a crowd, a lattice and places that two points share."""
    from terrajoin.points import BOX

    rng = np.random.default_rng(seed)
    xy = np.floor(rng.random((n, 2)) * BOX[2])
    xy[: n // 20], xy[n // 10 : n // 5] = xy[n // 20 : n // 10], 5e5 + np.floor(rng.random((n // 5 - n // 10, 2)) * 500)
    xy[-64:] = 1e5 + 1000.0 * np.stack(np.divmod(np.arange(64), 8), axis=1)
    return xy


@pytest.mark.parametrize("mode", ["iter", "batch"])
def test_searches_in_step_read_what_each_reads_alone(monkeypatch, mode):
    """Cells and pages of many groups at once are those of each alone, in far fewer array steps than groups."""
    from terrajoin.experiments import paged as G
    from terrajoin.functions import kernel as K
    from terrajoin.points import BOX

    index = G.points_index(crowd(1200, 4), 7)
    alone, together, areas = G.Log(), G.Log(), np.zeros(1200)
    for leaf in index.leaves():
        alone.read(index, leaf)
        for own in [index.kids[leaf]] if mode == "batch" else index.kids[leaf][:, None]:
            areas[own] = K.area(*G.cells_of_group(index, own, BOX, alone))
    calls, plain = [], K.clip
    monkeypatch.setattr(K, "clip", lambda *a: calls.append(1) or plain(*a))
    got = K.area(*G.diagram(index, BOX, together, mode))
    assert together.trace == alone.trace and together.phases == alone.phases and together.counts == alone.counts
    assert np.allclose(got, areas, rtol=1e-9) and len(calls) < 1200 / 2
    places = np.unique(index.xy, axis=0, return_index=True)[1]
    assert abs(got[places].sum() / BOX[2] ** 2 - 1) < 1e-9


@pytest.mark.parametrize("witness", ["each", "shared"])
def test_filters_in_step_keep_what_each_keeps_alone(monkeypatch, witness):
    """Candidates and pages of many groups at once are those of each alone, in far fewer array steps than candidates."""
    from terrajoin.experiments import lockstep as L
    from terrajoin.experiments import paged as G
    from terrajoin.functions import kernel as K
    from terrajoin.points import BOX

    p, q = G.points_index(crowd(900, 6)), G.points_index(crowd(1000, 7))
    groups = [m[:2] for m in L.cells(q, [q.kids[k] for k in q.leaves()], BOX)]
    alone = []
    for g in groups:
        log = G.Log()
        alone.append((G.batch_filter(p, *g, log, witness).tolist(), log.trace, log.counts.get("boxes_pruned", 0)))
    calls, plain = [], K.clip
    monkeypatch.setattr(K, "clip", lambda *a: calls.append(1) or plain(*a))
    got = L.filters(p, groups, witness, G.APPROXIMATE)
    assert [(c.tolist(), n.tolist(), b) for c, n, b in got] == alone and len(calls) < sum(len(a[0]) for a in alone)


def test_candidates_are_counted_with_cells_looked_up(monkeypatch):
    """Where only candidates are asked for, no cell of P is made again, and counts and pairs are those of the lazy join."""
    from terrajoin.experiments import lockstep as L
    from terrajoin.experiments import paged as G
    from terrajoin.points import BOX

    p = G.points_index(crowd(500, 8))
    q = G.points_index(crowd(600, 9), p.pages)
    want, log = G.join(p, q, BOX, "lazy")
    cells = G.whole(*G.diagram(p, BOX, G.Log()))
    # a diagram lists the cells by point
    made = L.cells(q, [q.kids[k] for k in q.leaves()], BOX)
    monkeypatch.setattr(L, "cells", None)
    got = G.Log()
    pairs = G.join_lazy(p, [(q.kids[k], *m) for k, m in zip(q.leaves(), made, strict=True)], BOX, got, cells_p=cells)
    assert sorted(map(tuple, pairs.tolist())) == sorted(want)
    assert all(got.counts[c] == log.counts[c] for c in ("candidates", "true_candidates", "missed", "inside"))


def test_window_of_a_thin_strip(monkeypatch):
    """The points of a window lie in a strip of the box, in crowds along lines; its cells never come from most of them."""
    import pandas as pd

    from terrajoin.functions import kernel as K
    from terrajoin.points import BOX
    from terrajoin.streaming import probe as S

    rng = np.random.default_rng(11)
    xy = np.stack([1e5 + rng.random(2400) * BOX[2] / 30, np.repeat(np.floor(rng.exponential(3e4, 120)), 20)], axis=1)
    rows = pd.DataFrame({"id": np.arange(2400), "side": np.arange(2400) % 2, "x": xy[:, 0], "y": xy[:, 1], "window_start": pd.Timestamp(0)})
    (pp, ps), (qp, qs) = (K.cells(xy[k::2], xy[k::2], BOX) for k in (0, 1))
    want = {(2 * i, 2 * j + 1) for i, j in zip(*K.meeting_by_blocks(pp, ps, qp, qs, 1e-12 * BOX[2], 5000), strict=True)}
    sizes, plain = [0], K.cells
    monkeypatch.setattr(K, "cells", lambda s, o, *k: sizes.append(len(o)) or plain(s, o, *k))
    got = S._window_pairs(rows)
    assert set(zip(got.p_id, got.q_id, strict=True)) == want and max(sizes) < 600


def test_regions_far_from_a_crowd_fetch_few_sites(spark, monkeypatch):
    """Regions in tiles without sites of P are answered by few of P's crowd, not by all of it."""
    from terrajoin.operators import join as J
    from terrajoin.points import BOX, PointSet

    rng = np.random.default_rng(12)
    frame = lambda a: PointSet(spark.createDataFrame([(i, *map(float, xy)) for i, xy in enumerate(a)], "id long, x double, y double"))
    p, q = frame(4.5e5 + rng.random((500, 2)) * 1e5), frame(rng.random((150, 2)) * BOX[2])
    from terrajoin.plans.diagram import diagram
    from terrajoin.plans.tiles import plan

    stored = []
    monkeypatch.setattr(J, "materialise", lambda df: stored.append(df.cache()) or stored[-1])
    tiles = plan(p.sites, BOX, 40)
    out = J.lazy_join(p.sites, diagram(q), tiles, "regions")
    want = {tuple(r) for r in J.overlap_join(p, q, "full", distinct_places=True).collect()}
    assert {(r.p_id, r.q_id) for r in out.collect()} == want
    late = stored[0].where("t is not null").collect()
    sites = np.array([(r.x, r.y) for r in p.sites.collect()])
    inside = [sum(any(np.hypot(*(s - c)) < np.hypot(*(np.array([r.wx, r.wy]) - c)) for c in np.reshape(r.t, (-1, 2))) for s in sites) for r in late]
    assert late and all(np.isfinite(r.wx) for r in late) and np.mean(inside) < len(sites) / 5
