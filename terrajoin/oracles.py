"""SQL twins of the queries, written independently of the engine: overlays from bisector lines, and plain definitions."""

from __future__ import annotations

B = 1000003.0
#: Fixed key expressions of the uniform sets.
SETS = {"U-supp": ("supplier", "s_suppkey", 211), "U-cust": ("customer", "c_custkey", 101), "U-part": ("part", "p_partkey", 307), "U-ord": ("orders", "o_orderkey", 401)}


def uniform(code: str, where: str = "true") -> str:
    name, k, a = SETS[code]
    h = lambda a: f"cast(((({k}*{k}) % 1000003) * ({k}+{a}) + {7919 * a}*{k} + {a * a}) % 1000003 as double)"
    return f"select cast({k} as bigint) as id, {h(a)} as x, {h(a + 6)} as y from {name} where {where}"


def events(where: str) -> str:
    return f"select event_id as id, {B} * (epoch_us(ts) - 1704067200000000) / 2592000000000.0 as x, {B} * value / 600.0 as y from events where {where}"


def embeddings(i: int) -> str:
    return f"select cast(vec_id as bigint) as id, (cast(embedding[{i + 1}] as double) + 1) * {B} / 2 as x, (cast(embedding[{i + 2}] as double) + 1) * {B} / 2 as y from embeddings"


def overlay(p: str, q: str, k: int = 40) -> str:
    """Common table expressions of an exact overlay. Mirror images across the box's sides make bisectors of the sides;
    a cell's corners are the crossings of two bisectors that no third excludes; its edges join the corners of a line."""
    out = [f"p as ({p})", f"q as ({q})"]
    for s in "pq":
        out += [
            f"{s}m as (select x, y from {s} union all select -x, y from {s} union all select {2 * B} - x, y from {s} union all select x, -y from {s} union all select x, {2 * B} - y from {s})",
            f"{s}d as (select {s}.id, {s}.x, {s}.y, m.x as mx, m.y as my, (m.x-{s}.x)*(m.x-{s}.x)+(m.y-{s}.y)*(m.y-{s}.y) as d from {s}, {s}m m where not (m.x = {s}.x and m.y = {s}.y))",
            # the nearest of all and the nearest of each direction, so that cells at thin places get their far neighbours
            f"{s}n as (select id, any_value(x) as x, any_value(y) as y, list_distinct(flatten(list(near))) as near from (select id, any_value(x) as x, any_value(y) as y, min_by({{'x': mx, 'y': my}}, d, {k // 2}) as near from {s}d group by id union all select id, any_value(x), any_value(y), min_by({{'x': mx, 'y': my}}, d, {max(2, k // 16)}) from {s}d group by id, floor(atan2(my-y, mx-x) * 2.5)) group by id)",
            f"{s}l as (select id, i, 2*(o.x-x) as a, 2*(o.y-y) as b, o.x*o.x+o.y*o.y-x*x-y*y as c from (select id, x, y, unnest(near) as o, unnest(range(len(near))) as i from {s}n))",
            f"{s}x as (select l.id, l.i, m.i as j, (l.c*m.b-m.c*l.b)/(l.a*m.b-m.a*l.b) as x, (l.a*m.c-m.a*l.c)/(l.a*m.b-m.a*l.b) as y from {s}l l join {s}l m on l.id = m.id and l.i < m.i where abs(l.a*m.b-m.a*l.b) > 1e-9)",
            f"{s}v as materialized (select v.* from {s}x v where v.x between -1 and {B + 1} and v.y between -1 and {B + 1} and not exists (select 1 from {s}l l where l.id = v.id and l.a*v.x+l.b*v.y > l.c + 1e-6*(abs(l.a)+abs(l.b))))",
            f"{s}e as materialized (select id, line, min_by(x, s) as x0, min_by(y, s) as y0, max_by(x, s) as x1, max_by(y, s) as y1 from (select id, i as line, x, y, x*0.7310585 + y*0.2689414 as s from {s}v union all select id, j, x, y, x*0.7310585 + y*0.2689414 from {s}v) group by id, line having count(*) > 1)",
        ]
    out.append("pc as materialized (select v.id as p_id, min_by(q.id, (q.x-v.x)*(q.x-v.x)+(q.y-v.y)*(q.y-v.y)) as q_id, v.x, v.y from pv v, q group by v.id, v.i, v.j, v.x, v.y)")
    out.append("qc as materialized (select min_by(p.id, (p.x-v.x)*(p.x-v.x)+(p.y-v.y)*(p.y-v.y)) as p_id, v.id as q_id, v.x, v.y from qv v, p group by v.id, v.i, v.j, v.x, v.y)")
    d = lambda a, b, c: f"(({b}.x1-{b}.x0)*({a}.y{c}-{b}.y0)-({b}.y1-{b}.y0)*({a}.x{c}-{b}.x0))"
    out.append(
        "ec as materialized (select p_id, q_id, e.x0 + (e.x1-e.x0)*d0/(d0-d1) as x, e.y0 + (e.y1-e.y0)*d0/(d0-d1) as y from (select e.id as p_id, f.id as q_id, e, "
        + f"{d('e', 'f', 0)} as d0, {d('e', 'f', 1)} as d1, {d('f', 'e', 0)} as g0, {d('f', 'e', 1)} as g1 from pe e join qe f on greatest(e.x0,e.x1) >= least(f.x0,f.x1) and least(e.x0,e.x1) <= greatest(f.x0,f.x1) and greatest(e.y0,e.y1) >= least(f.y0,f.y1) and least(e.y0,e.y1) <= greatest(f.y0,f.y1)) where d0*d1 < 0 and g0*g1 < 0)"
    )
    return "with " + ",\n".join(out) + "\n"


def pairs(p: str, q: str, k: int = 40) -> str:
    return overlay(p, q, k) + "select distinct cast(p_id as bigint) as p_id, cast(q_id as bigint) as q_id from (select p_id, q_id from pc union all select p_id, q_id from qc union all select p_id, q_id from ec)"


def in_pairs(p: str, q: str, then: str, k: int = 40, more: str = "") -> str:
    """``then`` over the pairs as ``r``."""
    return overlay(p, q, k) + ", r as (select distinct cast(p_id as bigint) as p_id, cast(q_id as bigint) as q_id from (select p_id, q_id from pc union all select p_id, q_id from qc union all select p_id, q_id from ec))" + more + " " + then


SHOELACE = "abs(sum(x * yn - xn * y)) / 2"


def polygon_area(source: str, keys: str) -> str:
    """Area by keys of the corners of convex polygons, in order of the angle about their mean."""
    return (
        f"select {keys}, {SHOELACE} as area from (select {keys}, x-mx as x, y-my as y, coalesce(lead(x-mx) over w, first_value(x-mx) over w) as xn, coalesce(lead(y-my) over w, first_value(y-my) over w) as yn "
        f"from (select *, avg(x) over (partition by {keys}) as mx, avg(y) over (partition by {keys}) as my from {source}) window w as (partition by {keys} order by atan2(y-my, x-mx) rows between unbounded preceding and unbounded following)) group by {keys}"
    )


def regions(p: str, q: str, k: int = 40) -> str:
    """Corners of shared regions: corners of one cell inside the other, and crossings of edges."""
    return overlay(p, q, k) + ", g as (select p_id, q_id, x, y from pc union all select p_id, q_id, x, y from qc union all select p_id, q_id, x, y from ec), ar as (" + polygon_area("g", "p_id, q_id") + ") "


def nearest(places: str, sites: str) -> str:
    """(l_id, p_id) by definition; integer places, ties by id."""
    return f"select l.id as l_id, min_by(s.id, (s.x-l.x)*(s.x-l.x)+(s.y-l.y)*(s.y-l.y) + s.id * 1e-7) as p_id from ({places}) l, ({sites}) s group by l.id"
