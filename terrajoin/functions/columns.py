"""Geometry as column expressions: no Python runs on the executors. For small sets, tests and SQL users; the numpy
kernel does the bulk work. Polygons are arrays of ``struct<x, y>``, counter-clockwise."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

POLYGON = "array<struct<x:double,y:double>>"


def _col(c) -> Column:
    return F.col(c) if isinstance(c, str) else c


def point(x, y) -> Column:
    return F.struct(_col(x).cast("double").alias("x"), _col(y).cast("double").alias("y"))


def box_polygon(box: tuple) -> Column:
    x0, y0, x1, y1 = (F.lit(float(v)) for v in box)
    return F.array(point(x0, y0), point(x1, y0), point(x1, y1), point(x0, y1))


def structs(flat_poly) -> Column:
    """From flat coordinates."""
    c = _col(flat_poly)
    n = (F.size(c) / 2).cast("int")
    return F.when(n > 0, F.transform(F.sequence(F.lit(0), n - 1), lambda i: point(F.get(c, 2 * i), F.get(c, 2 * i + 1)))).otherwise(F.array().cast(POLYGON))


def flat(poly) -> Column:
    return F.flatten(F.transform(_col(poly), lambda v: F.array(v["x"], v["y"])))


def bisector(px, py, ox, oy) -> Column:
    """Half-plane ``a x + b y <= c`` of the places at least as near to p as to o."""
    px, py, ox, oy = map(_col, (px, py, ox, oy))
    return F.struct((2 * (ox - px)).alias("a"), (2 * (oy - py)).alias("b"), (ox * ox + oy * oy - px * px - py * py).alias("c"))


def clip(poly, half: Column, eps: float = 1e-9) -> Column:
    """The part of a convex polygon in a half-plane. Each edge gives its start if that is inside and the crossing if its
    ends lie on different sides."""
    poly = _col(poly)
    n = F.size(poly)
    side = lambda v: half["a"] * v["x"] + half["b"] * v["y"] - half["c"]
    tol = F.lit(eps) * (F.abs(half["a"]) + F.abs(half["b"]))
    signed = F.transform(poly, lambda v: F.struct(v["x"].alias("x"), v["y"].alias("y"), side(v).alias("d")))

    def edge(v: Column, i: Column) -> Column:
        w = F.get(signed, F.pmod(i + 1, n))
        f = F.try_divide(v["d"], v["d"] - w["d"])
        cross = point(v["x"] + f * (w["x"] - v["x"]), v["y"] + f * (w["y"] - v["y"]))
        start = point(v["x"], v["y"])
        inside, inside_w = v["d"] <= tol, w["d"] <= tol
        none = F.array().cast(POLYGON)
        # a crossing next to a vertex that counts as inside is that vertex
        near_v, near_w = F.abs(v["d"]) <= tol, F.abs(w["d"]) <= tol
        return F.when(inside & inside_w, F.array(start)).when(inside, F.when(near_v, F.array(start)).otherwise(F.array(start, cross))).when(inside_w, F.when(near_w, none).otherwise(F.array(cross))).otherwise(none)

    out = F.flatten(F.transform(signed, edge))
    return F.when(n == 0, poly).otherwise(F.when(F.size(out) < 3, F.array().cast(POLYGON)).otherwise(out))


def cell_of(px, py, neighbours, box: tuple) -> Column:
    """Cell of a site from an array of ``struct<x, y>``, nearest first; neighbours beyond twice the reach change nothing
    and are skipped."""
    px, py = _col(px), _col(py)
    by_distance = F.array_sort(F.transform(_col(neighbours), lambda o: F.struct(((o["x"] - px) * (o["x"] - px) + (o["y"] - py) * (o["y"] - py)).alias("d"), o["x"].alias("x"), o["y"].alias("y"))))

    def step(poly: Column, o: Column) -> Column:
        far = F.array_max(F.transform(poly, lambda v: (v["x"] - px) * (v["x"] - px) + (v["y"] - py) * (v["y"] - py)))
        return F.when((o["d"] > 4 * far) | (o["d"] == 0), poly).otherwise(clip(poly, bisector(px, py, o["x"], o["y"])))

    return F.aggregate(by_distance, box_polygon(box), step)


def brute_cells(sites: DataFrame, box: tuple) -> DataFrame:
    """(id, x, y, poly) of each site among all."""
    others = sites.agg(F.collect_list(F.struct("x", "y")).alias("others"))
    return sites.crossJoin(others).select("id", "x", "y", cell_of("x", "y", "others", box).alias("poly"))


def contains(poly, x, y) -> Column:
    """Place on or inside a polygon."""
    poly, x, y = _col(poly), _col(x), _col(y)
    n = F.size(poly)

    def left_of(v: Column, i: Column) -> Column:
        w = F.get(poly, F.pmod(i + 1, n))
        return (w["x"] - v["x"]) * (y - v["y"]) - (w["y"] - v["y"]) * (x - v["x"]) >= 0

    return (n > 2) & F.forall(F.transform(poly, left_of), lambda b: b)


def _parted(a: Column, b: Column, tiny: float) -> Column:
    """Some edge of ``a`` has all of ``b`` on its outer side, at a depth of at most ``tiny``."""
    n = F.size(a)

    def outer(v: Column, i: Column) -> Column:
        w = F.get(a, F.pmod(i + 1, n))
        nx, ny = w["y"] - v["y"], v["x"] - w["x"]
        length = F.hypot(nx, ny)
        depth = F.array_min(F.transform(b, lambda u: nx * (u["x"] - v["x"]) + ny * (u["y"] - v["y"])))
        return (length > 0) & (depth >= -tiny * length)

    return F.exists(F.transform(a, outer), lambda x: x)


def meets(a, b, tiny: float = 1e-6) -> Column:
    """Whether two convex polygons share more than contact."""
    a, b = _col(a), _col(b)
    return (F.size(a) > 2) & (F.size(b) > 2) & ~_parted(a, b, tiny) & ~_parted(b, a, tiny)


def intersect(a, b) -> Column:
    """Shared region: the first cut by each edge of the second."""
    a, b = _col(a), _col(b)
    n = F.size(b)
    halves = F.transform(b, lambda v, i: F.struct((F.get(b, F.pmod(i + 1, n))["y"] - v["y"]).alias("a"), (v["x"] - F.get(b, F.pmod(i + 1, n))["x"]).alias("b"), v["x"].alias("x"), v["y"].alias("y")))
    halves = F.transform(halves, lambda h: F.struct(h["a"].alias("a"), h["b"].alias("b"), (h["a"] * h["x"] + h["b"] * h["y"]).alias("c")))
    return F.aggregate(halves, a, lambda p, h: clip(p, h))


def area(poly) -> Column:
    poly = _col(poly)
    n = F.size(poly)
    o = F.get(poly, F.lit(0))
    parts = F.transform(poly, lambda v, i: (v["x"] - o["x"]) * (F.get(poly, F.pmod(i + 1, n))["y"] - o["y"]) - (v["y"] - o["y"]) * (F.get(poly, F.pmod(i + 1, n))["x"] - o["x"]))
    return F.when(n > 2, 0.5 * F.abs(F.aggregate(parts, F.lit(0.0), lambda s, x: s + x))).otherwise(F.lit(0.0))


def centroid(poly, weight: str = "area") -> Column:
    """Centre of a polygon by area, or the plain mean of its vertices."""
    poly = _col(poly)
    n = F.size(poly)
    mean = point(F.aggregate(poly, F.lit(0.0), lambda s, v: s + v["x"]) / n, F.aggregate(poly, F.lit(0.0), lambda s, v: s + v["y"]) / n)
    if weight == "plain":
        return mean
    o = F.get(poly, F.lit(0))
    parts = F.transform(
        poly,
        lambda v, i: F.struct(
            ((v["x"] - o["x"]) * (F.get(poly, F.pmod(i + 1, n))["y"] - o["y"]) - (v["y"] - o["y"]) * (F.get(poly, F.pmod(i + 1, n))["x"] - o["x"])).alias("w"),
            ((v["x"] + F.get(poly, F.pmod(i + 1, n))["x"] + o["x"]) / 3).alias("x"),
            ((v["y"] + F.get(poly, F.pmod(i + 1, n))["y"] + o["y"]) / 3).alias("y"),
        ),
    )
    total = F.aggregate(parts, F.lit(0.0), lambda s, t: s + t["w"])
    by_area = point(F.try_divide(F.aggregate(parts, F.lit(0.0), lambda s, t: s + t["w"] * t["x"]), total), F.try_divide(F.aggregate(parts, F.lit(0.0), lambda s, t: s + t["w"] * t["y"]), total))
    return F.when(total != 0, by_area).otherwise(mean)


def mbr(poly) -> Column:
    poly = _col(poly)
    one = lambda f, a: f(F.transform(poly, lambda v: v[a]))
    return F.struct(one(F.array_min, "x").alias("x0"), one(F.array_min, "y").alias("y0"), one(F.array_max, "x").alias("x1"), one(F.array_max, "y").alias("y1"))


def mindist_box(box, x, y) -> Column:
    """Distance of a place from a box ``struct<x0, y0, x1, y1>``, zero inside."""
    box, x, y = _col(box), _col(x), _col(y)
    return F.hypot(F.greatest(box["x0"] - x, F.lit(0.0), x - box["x1"]), F.greatest(box["y0"] - y, F.lit(0.0), y - box["y1"]))


def mindist_seg(ax, ay, bx, by, x, y) -> Column:
    """Distance of a place from a segment."""
    ax, ay, bx, by, x, y = map(_col, (ax, ay, bx, by, x, y))
    f = F.coalesce(F.try_divide((x - ax) * (bx - ax) + (y - ay) * (by - ay), (bx - ax) * (bx - ax) + (by - ay) * (by - ay)), F.lit(0.0))
    f = F.greatest(F.lit(0.0), F.least(F.lit(1.0), f))
    return F.hypot(x - ax - f * (bx - ax), y - ay - f * (by - ay))


def in_phi(ax, ay, bx, by, px, py, x, y) -> Column:
    """Whether a place is at least as near to p as to every place of a segment.

    Three bands across the segment: beyond an end the nearest place is that end, so p's bisector with it decides;
    between them the distance to the line decides, and the border is a parabola with p as its focus.
    """
    ax, ay, bx, by, px, py, x, y = map(_col, (ax, ay, bx, by, px, py, x, y))
    ux, uy = bx - ax, by - ay
    length = ux * ux + uy * uy
    along = (x - ax) * ux + (y - ay) * uy
    own = (x - px) * (x - px) + (y - py) * (y - py)
    start, end = (x - ax) * (x - ax) + (y - ay) * (y - ay), (x - bx) * (x - bx) + (y - by) * (y - by)
    across = (x - ax) * uy - (y - ay) * ux
    return F.when(along <= 0, own <= start).when(along >= length, own <= end).otherwise(own * length <= across * across)


def poly_in_phi(poly, ax, ay, bx, by, px, py) -> Column:
    """All of a convex polygon is in the region of :func:`in_phi`: that region is convex, so its corners decide."""
    return F.forall(_col(poly), lambda v: in_phi(ax, ay, bx, by, px, py, v["x"], v["y"]))


def box_meets(box, poly) -> Column:
    box = _col(box)
    corners = F.array(point(box["x0"], box["y0"]), point(box["x1"], box["y0"]), point(box["x1"], box["y1"]), point(box["x0"], box["y1"]))
    return meets(corners, poly, 0.0)


def box_pruned(box, poly, px, py, form: str = "mindist") -> Column:
    """Whether site p keeps all places of a box from owning any place of the polygon (which the box doesn't touch).

    ``sides`` tests the four sides' regions; ``mindist`` is the same from outside a box: each corner of the polygon is at
    least as near to p as to the box.
    """
    box, poly, px, py = map(_col, (box, poly, px, py))
    if form == "sides":
        x0, y0, x1, y1 = box["x0"], box["y0"], box["x1"], box["y1"]
        sides = ((x0, y0, x1, y0), (x1, y0, x1, y1), (x1, y1, x0, y1), (x0, y1, x0, y0))
        ok = F.lit(True)
        for s in sides:
            ok = ok & poly_in_phi(poly, *s, px, py)
    else:
        ok = F.forall(poly, lambda v: F.hypot(v["x"] - px, v["y"] - py) <= mindist_box(box, v["x"], v["y"]))
    return ok & ~box_meets(box, poly)


def reach_discs(poly, px, py) -> Column:
    """Discs around a cell's corners through its site; only a site inside one of them can change the cell."""
    px, py = _col(px), _col(py)
    return F.transform(_col(poly), lambda v: F.struct(v["x"].alias("x"), v["y"].alias("y"), F.hypot(v["x"] - px, v["y"] - py).alias("r")))


def may_refine(poly, px, py, x, y) -> Column:
    x, y = _col(x), _col(y)
    return F.exists(reach_discs(poly, px, py), lambda d: F.hypot(d["x"] - x, d["y"] - y) < d["r"])


def may_refine_box(poly, px, py, box) -> Column:
    return F.exists(reach_discs(poly, px, py), lambda d: mindist_box(box, d["x"], d["y"]) < d["r"])


def dominated(px, py, wx, wy, poly) -> Column:
    """Witness w keeps p out of the polygon: their bisector's half-plane of p doesn't enter it."""
    px, py, wx, wy = map(_col, (px, py, wx, wy))
    return F.forall(_col(poly), lambda v: (v["x"] - wx) * (v["x"] - wx) + (v["y"] - wy) * (v["y"] - wy) <= (v["x"] - px) * (v["x"] - px) + (v["y"] - py) * (v["y"] - py))


def side_sign(ax, ay, bx, by, x, y) -> Column:
    """-1, 0 or 1: on which side of the line from a to b a place lies. Exact for integer coordinates below 2**21."""
    ax, ay, bx, by, x, y = (_col(c).cast("decimal(18,0)") for c in (ax, ay, bx, by, x, y))
    return F.signum((bx - ax) * (y - ay) - (by - ay) * (x - ax)).cast("int")


def morton(ix, iy, bits: int = 20) -> Column:
    """Interleaved bits of two integers."""
    out = F.lit(0).cast("long")
    for k in range(bits):
        out = out.bitwiseOR(F.shiftleft(F.shiftright(_col(ix).cast("long"), k).bitwiseAND(F.lit(1).cast("long")), 2 * k)).bitwiseOR(F.shiftleft(F.shiftright(_col(iy).cast("long"), k).bitwiseAND(F.lit(1).cast("long")), 2 * k + 1))
    return out


def hilbert(ix, iy, bits: int = 16) -> Column:
    """Place on the Hilbert curve of order ``bits``."""
    zero = F.struct(_col(ix).cast("long").alias("x"), _col(iy).cast("long").alias("y"), F.lit(0).cast("long").alias("d"))

    def step(s: Column, k: Column) -> Column:
        side = F.call_function("shiftleft", F.lit(1).cast("long"), k.cast("int"))
        rx = F.when(s["x"].bitwiseAND(side) > 0, 1).otherwise(0)
        ry = F.when(s["y"].bitwiseAND(side) > 0, 1).otherwise(0)
        d = s["d"] + side * side * F.when(rx == 1, F.when(ry == 1, 2).otherwise(3)).otherwise(F.when(ry == 1, 1).otherwise(0))
        low = side - 1
        x, y = s["x"].bitwiseAND(low), s["y"].bitwiseAND(low)
        turned_x, turned_y = F.when(rx == 1, low - x).otherwise(x), F.when(rx == 1, low - y).otherwise(y)
        return F.struct(F.when(ry == 0, turned_y).otherwise(x).alias("x"), F.when(ry == 0, turned_x).otherwise(y).alias("y"), d.alias("d"))

    return F.aggregate(F.sequence(F.lit(bits - 1), F.lit(0), F.lit(-1)), zero, step)["d"]
