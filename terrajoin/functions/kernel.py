"""Convex polygons in numpy, many at a time.

A batch of polygons is a pair: vertices ``(n, v, 2)``, counter-clockwise and padded, and the number of vertices of each.
"""

from __future__ import annotations

import numpy as np

#: Shared regions smaller than this part of the box count as mere contact.
CONTACT = 1e-12


def box_polygons(box: tuple[float, float, float, float], n: int, room: int = 12) -> tuple[np.ndarray, np.ndarray]:
    x0, y0, x1, y1 = box
    out = np.zeros((n, room, 2))
    out[:, :4] = [(x0, y0), (x1, y0), (x1, y1), (x0, y1)]
    return out, np.full(n, 4)


def clip(poly: np.ndarray, size: np.ndarray, a: np.ndarray, b: np.ndarray, c: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Cut each polygon with its half-plane ``a x + b y <= c``. What is outside of a convex polygon is one run of
    vertices; two new ones take its place."""
    n, room = poly.shape[:2]
    if not n:
        return poly, size
    place = np.arange(room)
    valid = place[None, :] < size[:, None]
    d = a[:, None] * poly[:, :, 0] + b[:, None] * poly[:, :, 1] - c[:, None]
    scale = np.abs(a) + np.abs(b) + 1e-300
    outside = (d > 1e-12 * scale[:, None] * (1 + np.abs(poly).max(axis=(1, 2)))[:, None]) & valid
    count = outside.sum(axis=1)
    size = size.copy()
    size[(count == size)] = 0
    rows = np.flatnonzero((count > 0) & (count < (valid.sum(axis=1))))
    if not len(rows):
        return poly, size
    if (size[rows] - count[rows] + 2).max() > room:
        poly = np.concatenate([poly, np.zeros((n, room, 2))], axis=1)
        return _cut(poly, size, rows, np.concatenate([d, np.zeros_like(d)], axis=1), np.concatenate([outside, np.zeros_like(outside)], axis=1), count)
    return _cut(poly.copy(), size, rows, d, outside, count)


def _cut(poly, size, rows, d, outside, count):
    p, s, o, dd = poly[rows], size[rows], outside[rows], d[rows]
    room = p.shape[1]
    i = np.arange(len(rows))
    before = o[i[:, None], (np.arange(room)[None, :] - 1) % s[:, None]]
    first = (o & ~before).argmax(axis=1)  # first vertex of the run outside
    last = (first + count[rows] - 1) % s
    prev, nxt = (first - 1) % s, (last + 1) % s
    f1 = dd[i, prev] / (dd[i, prev] - dd[i, first])
    f2 = dd[i, nxt] / (dd[i, nxt] - dd[i, last])
    q1 = p[i, prev] + f1[:, None] * (p[i, first] - p[i, prev])
    q2 = p[i, nxt] + f2[:, None] * (p[i, last] - p[i, nxt])
    left = s - count[rows]
    out = p[i[:, None], (nxt[:, None] + np.arange(room)[None, :]) % s[:, None]]
    out[i, left], out[i, left + 1] = q1, q2
    poly[rows], size[rows] = out, left + 2
    return poly, size


def area(poly: np.ndarray, size: np.ndarray) -> np.ndarray:
    """Shoelace about the first vertex."""
    if not len(poly):
        return np.zeros(0)
    v = np.arange(poly.shape[1])[None, :] < size[:, None]
    p = np.where(v[:, :, None], poly - poly[:, :1], 0.0)
    q = np.roll(p, -1, axis=1)
    return 0.5 * np.abs((p[:, :, 0] * q[:, :, 1] - q[:, :, 0] * p[:, :, 1]).sum(axis=1))


def centroid(poly: np.ndarray, size: np.ndarray) -> np.ndarray:
    """Mean of the vertices: inside a convex polygon, and all that an order by distance needs."""
    v = (np.arange(poly.shape[1])[None, :] < size[:, None])[:, :, None]
    return (poly * v).sum(axis=1) / np.maximum(size, 1)[:, None]


def bounds(poly: np.ndarray, size: np.ndarray) -> np.ndarray:
    v = (np.arange(poly.shape[1])[None, :] < size[:, None])[:, :, None]
    return np.hstack([np.where(v, poly, np.inf).min(axis=1), np.where(v, poly, -np.inf).max(axis=1)])


def reach(poly: np.ndarray, size: np.ndarray, sites: np.ndarray) -> np.ndarray:
    """Distance from each site to its polygon's furthest vertex."""
    v = np.arange(poly.shape[1])[None, :] < size[:, None]
    d = np.hypot(poly[:, :, 0] - sites[:, None, 0], poly[:, :, 1] - sites[:, None, 1])
    return np.where(v, d, 0.0).max(axis=1)


def bisector(p: np.ndarray, o: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Half-plane of the places at least as near to ``p`` as to ``o``."""
    return 2 * (o[:, 0] - p[:, 0]), 2 * (o[:, 1] - p[:, 1]), (o**2).sum(axis=1) - (p**2).sum(axis=1)


def cells(sites: np.ndarray, others: np.ndarray, box: tuple, first: int = 32) -> tuple[np.ndarray, np.ndarray]:
    """Cells of ``sites`` among ``others`` (their own places are skipped), clipped to the box.

    Neighbours come nearest first; a cell is done once the next neighbour is beyond twice its reach. The nearest
    ``first`` are sorted for all, further ones only for the cells that are still open.
    """
    poly, size = box_polygons(box, len(sites))
    if not len(others):
        return poly, size
    for at in range(0, len(sites), 512):
        some = slice(at, at + 512)
        d = ((sites[some, None, :] - others[None, :, :]) ** 2).sum(axis=2)
        d[d == 0] = np.inf
        p, s = _nearest_first(sites[some], others, d, poly[some], size[some], first)
        if p.shape[1] > poly.shape[1]:
            poly = np.concatenate([poly, np.zeros((len(poly), p.shape[1] - poly.shape[1], 2))], axis=1)
        poly[some, : p.shape[1]], size[some] = p, s
    return poly, size


def _nearest_first(sites, others, d, poly, size, take):
    take = min(take, d.shape[1])
    near = np.argpartition(d, take - 1, axis=1)[:, :take] if take < d.shape[1] else np.argsort(d, axis=1)
    rows = np.arange(len(sites))
    near = near[rows[:, None], np.argsort(d[rows[:, None], near], axis=1)]
    open_, k = rows, 0
    far = reach(poly, size, sites)
    while len(open_) and k < take:
        dist = d[open_, near[open_, k]]
        go = (dist < 4 * far[open_] ** 2) & np.isfinite(dist)
        open_ = open_[go]
        if not len(open_):
            break
        p, s = clip(poly[open_], size[open_], *bisector(sites[open_], others[near[open_, k]]))
        if p.shape[1] > poly.shape[1]:
            poly = np.concatenate([poly, np.zeros((len(poly), p.shape[1] - poly.shape[1], 2))], axis=1)
        poly[open_], size[open_] = p, s
        far[open_] = reach(p, s, sites[open_])
        k += 1
    if len(open_) and take < d.shape[1]:
        p, s = _nearest_first(sites[open_], others, d[open_], poly[open_], size[open_], take * 4)
        if p.shape[1] > poly.shape[1]:
            poly = np.concatenate([poly, np.zeros((len(poly), p.shape[1] - poly.shape[1], 2))], axis=1)
        poly[open_, : p.shape[1]], size[open_] = p, s
    return poly, size


def blocks_of(xy: np.ndarray, most: int) -> list[np.ndarray]:
    """Rows in groups of at most ``most`` that lie side by side: strips by x, cut by y."""
    strips = max(1, int(np.sqrt(-(-len(xy) // most))))
    out = []
    for s in np.array_split(np.argsort(xy[:, 0], kind="stable"), strips):
        s = s[np.argsort(xy[s, 1], kind="stable")]
        out += [s[k : k + most] for k in range(0, len(s), most)]
    return out


def cells_by_blocks(sites: np.ndarray, box: tuple, most: int = 256, rows: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Cells of all sites of a set, or of some ``rows`` of it, block by block among the sites around; those whose reach goes
    farther are made again among four times as wide surroundings, at last among all."""
    rows = np.arange(len(sites)) if rows is None else rows
    if len(sites) <= 4 * most:
        return cells(sites[rows], sites, box)
    parts: list = [None] * len(sites)
    sides = np.array([box[2] - box[0], box[3] - box[1]])
    least = np.sqrt(most / len(sites)) * sides / 2
    todo = [(rows[own], 1.0) for own in blocks_of(sites[rows], most)]
    while todo:
        own, wide = todo.pop()
        at = sites[own]
        low, high = at.min(axis=0), at.max(axis=0)
        grow = wide * np.maximum((high - low) / 2, least)
        low, high = low - grow, high + grow
        all_ = (low <= box[:2]).all() and (high >= box[2:]).all()
        near = sites if all_ else sites[((sites >= low) & (sites <= high)).all(axis=1)]
        poly, size = cells(at, near, box)
        v = np.arange(poly.shape[1])[None, :] < size[:, None]
        r = np.hypot(poly[:, :, 0] - at[:, None, 0], poly[:, :, 1] - at[:, None, 1])
        ok = np.ones(len(own), bool)
        for axis in (0, 1):
            if low[axis] > box[axis]:
                ok &= np.where(v, poly[:, :, axis] - r, np.inf).min(axis=1) >= low[axis]
            if high[axis] < box[axis + 2]:
                ok &= np.where(v, poly[:, :, axis] + r, -np.inf).max(axis=1) <= high[axis]
        for k in np.flatnonzero(ok).tolist():
            parts[own[k]] = poly[k, : size[k]].ravel()
        if not ok.all():
            todo.append((own[~ok], 4 * wide))
    return padded([parts[k] for k in rows.tolist()])


def meeting_by_blocks(pp: np.ndarray, ps: np.ndarray, qp: np.ndarray, qs: np.ndarray, tiny: float, most: int = 256) -> tuple[np.ndarray, np.ndarray]:
    """Index pairs of polygons whose interiors share a place; a block of P is compared with what lies about it."""
    a, b = bounds(pp, ps), bounds(qp, qs)
    found = [np.zeros((2, 0), np.int64)]
    for own in blocks_of(centroid(pp, ps), most):
        low, high = a[own, :2].min(axis=0), a[own, 2:].max(axis=0)
        near = np.flatnonzero(((b[:, :2] < high) & (b[:, 2:] > low)).all(axis=1))
        for at in range(0, len(near), 1 << 14):
            some = near[at : at + (1 << 14)]
            x, y = a[own][:, None], b[some][None]
            i, j = np.nonzero((x[:, :, 0] < y[:, :, 2]) & (y[:, :, 0] < x[:, :, 2]) & (x[:, :, 1] < y[:, :, 3]) & (y[:, :, 1] < x[:, :, 3]))
            i, j = own[i], some[j]
            # polygons of many corners apart from the others, which needn't have room for as many
            order = np.argsort(np.maximum(ps[i], qs[j]), kind="stable")
            i, j = i[order], j[order]
            few = int(np.searchsorted(np.maximum(ps[i], qs[j]), 10, "right"))
            for k, end in [*((k, min(k + (1 << 12), few)) for k in range(0, few, 1 << 12)), *((k, min(k + 256, len(i))) for k in range(few, len(i), 256))]:
                m, n = i[k:end], j[k:end]
                ok = meets(pp[m, : max(1, int(ps[m].max()))], ps[m], qp[n, : max(1, int(qs[n].max()))], qs[n], tiny)
                found.append(np.stack([m[ok], n[ok]]))
    return tuple(np.concatenate(found, axis=1))


def meets(pa_: np.ndarray, na: np.ndarray, pb: np.ndarray, nb: np.ndarray, tiny: float = 0.0) -> np.ndarray:
    """Whether the interiors of polygon pairs share a place: no edge of either parts them. ``tiny`` is the least depth."""
    apart = np.zeros(len(pa_), bool)
    for p, n, q, m in ((pa_, na, pb, nb), (pb, nb, pa_, na)):
        for k in range(int(n.max()) if len(n) else 0):
            i = np.arange(len(p))
            has = k < n
            u, v = p[i, np.minimum(k, n - 1)], p[i, (k + 1) % np.maximum(n, 1)]
            nx, ny = v[:, 1] - u[:, 1], u[:, 0] - v[:, 0]
            norm = np.hypot(nx, ny)
            d = (nx[:, None] * (q[:, :, 0] - u[:, None, 0]) + ny[:, None] * (q[:, :, 1] - u[:, None, 1])) / np.maximum(norm, 1e-300)[:, None]
            d = np.where(np.arange(q.shape[1])[None, :] < m[:, None], d, np.inf).min(axis=1)
            apart |= has & (norm > 0) & (d >= -tiny)
    return ~apart & (na > 2) & (nb > 2)


def intersect(pa_: np.ndarray, na: np.ndarray, pb: np.ndarray, nb: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Shared regions of polygon pairs: the first clipped by the edges of the second."""
    poly, size = pa_.copy(), na.copy()
    i = np.arange(len(poly))
    for k in range(int(nb.max()) if len(nb) else 0):
        has = np.flatnonzero((k < nb) & (size > 0))
        if not len(has):
            continue
        u, v = pb[i[has], k], pb[i[has], (k + 1) % nb[has]]
        a, b = v[:, 1] - u[:, 1], u[:, 0] - v[:, 0]
        p, s = clip(poly[has], size[has], a, b, a * u[:, 0] + b * u[:, 1])
        if p.shape[1] > poly.shape[1]:
            poly = np.concatenate([poly, np.zeros((len(poly), p.shape[1] - poly.shape[1], 2))], axis=1)
        poly[has], size[has] = p, s
    return poly, size


def padded(lists: list) -> tuple[np.ndarray, np.ndarray]:
    """A batch from flat coordinate lists ``[x0, y0, x1, y1, ...]``."""
    size = np.array([len(x) // 2 for x in lists], np.int64)
    out = np.zeros((len(lists), max(12, int(size.max()) + 2 if len(size) else 0), 2))
    for i, x in enumerate(lists):
        out[i, : size[i]] = np.reshape(x, (-1, 2))
    return out, size


def padded_flat(values: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """A batch from the values and offsets of an Arrow list array of flat coordinates."""
    size = np.diff(offsets) // 2
    room = max(12, int(size.max()) + 2 if len(size) else 0)
    out = np.zeros((len(size), room, 2))
    v = np.arange(room)[None, :] < size[:, None]
    out[v] = values[offsets[0] : offsets[-1]].reshape(-1, 2)
    return out, size


def flat(poly: np.ndarray, size: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Values and offsets of flat coordinate lists."""
    v = np.arange(poly.shape[1])[None, :] < size[:, None]
    return poly[v].ravel(), np.concatenate([[0], np.cumsum(2 * size)]).astype(np.int32)
