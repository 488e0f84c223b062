"""numpy kernels: one task's points and boxes to index pairs (box, point). All use closed boxes."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np

Pairs = tuple[np.ndarray, np.ndarray]
_NONE = np.zeros(0, np.int64)


def _expand(lo: np.ndarray, hi: np.ndarray) -> Pairs:
    """(row, position) for all positions in [lo, hi) of each row."""
    n = np.maximum(hi - lo, 0)
    row = np.repeat(np.arange(len(n)), n)
    return row, np.arange(len(row)) - np.repeat(np.cumsum(n) - n, n) + lo[row]


#: Candidates that are held at once; those beyond are tested in further blocks.
BLOCK = 1 << 20


def _tested(p: np.ndarray, b: np.ndarray, order: np.ndarray, row: np.ndarray, lo: np.ndarray, hi: np.ndarray, counters: dict | None) -> Pairs:
    """Pairs of box row[k] and the points at [lo[k], hi[k]) of an order, tested block by block, so that memory follows the pairs and not the candidates."""
    ends = np.cumsum(np.maximum(hi - lo, 0))
    total = int(ends[-1]) if len(ends) else 0
    _count(counters, candidates=total)
    qs, ps = [], []
    for first in range(0, total, BLOCK):
        last = min(first + BLOCK, total)
        k0, k1 = np.searchsorted(ends, first, "right"), np.searchsorted(ends, last, "left") + 1
        begin = ends[k0:k1] - np.maximum(hi[k0:k1] - lo[k0:k1], 0)
        k, pos = _expand(lo[k0:k1] + np.maximum(first - begin, 0), np.minimum(hi[k0:k1], lo[k0:k1] + (last - begin)))
        i, q = order[pos], row[k0:k1][k]
        keep = (p[i, 0] >= b[q, 0]) & (p[i, 0] <= b[q, 1]) & (p[i, 1] >= b[q, 2]) & (p[i, 1] <= b[q, 3])
        qs.append(q[keep]), ps.append(i[keep])
    return (np.concatenate(qs), np.concatenate(ps)) if qs else (_NONE, _NONE)


#: Points and boxes of a block of `crossed`; sets with fewer candidates than FEW are not worth one.
ACROSS, DOWN, FEW = 8192, 128, 4096


def _set(hit: np.ndarray) -> np.ndarray:
    """Flat places of the true values, few as they are: eight flags are looked at as one number first."""
    flat = hit.reshape(-1)
    whole = len(flat) // 8 * 8
    some = np.flatnonzero(flat[:whole].view(np.uint64) != 0)
    g, k = np.nonzero(flat[:whole].reshape(-1, 8)[some])
    return np.concatenate([some[g] * 8 + k, whole + np.flatnonzero(flat[whole:])])


def crossed(p: np.ndarray, b: np.ndarray) -> Iterator[Pairs]:
    """All boxes against all points, block by block: every pair is tested on x, those left in full.

    The first test is on 32-bit floats: rounding keeps the order, so it loses no pair.
    """
    with np.errstate(over="ignore"):
        x, low, high = (v.astype(np.float32) for v in (p[:, 0], b[:, :1], b[:, 1:2]))
    held = np.empty((2, min(DOWN, len(b)), min(ACROSS, len(p))), bool)
    for j in range(0, len(p), ACROSS):
        xs, own = x[j:j + ACROSS], p[j:j + ACROSS]
        for i in range(0, len(b), DOWN):
            c = b[i:i + DOWN]
            hit = np.greater_equal(xs, low[i:i + DOWN], out=held[0, :len(c), :len(xs)])
            hit &= np.less_equal(xs, high[i:i + DOWN], out=held[1, :len(c), :len(xs)])
            q, k = np.divmod(_set(hit), len(xs))
            keep = (own[k, 0] >= c[q, 0]) & (own[k, 0] <= c[q, 1]) & (own[k, 1] >= c[q, 2]) & (own[k, 1] <= c[q, 3])
            if keep.any():
                yield q[keep] + i, k[keep] + j


def brute(p: np.ndarray, b: np.ndarray, counters: dict | None = None) -> Pairs:
    hit = (p[None, :, 0] >= b[:, None, 0]) & (p[None, :, 0] <= b[:, None, 1]) & (p[None, :, 1] >= b[:, None, 2]) & (p[None, :, 1] <= b[:, None, 3])
    return np.nonzero(hit)


def scan(p: np.ndarray, b: np.ndarray, counters: dict | None = None) -> Pairs:
    """Points sorted on x; each box scans its x-range and tests y."""
    order = np.argsort(p[:, 0], kind="stable")
    x = p[order, 0]
    return _tested(p, b, order, np.arange(len(b)), np.searchsorted(x, b[:, 0]), np.searchsorted(x, b[:, 1], "right"), counters)


def _count(counters, **add) -> None:
    if counters is not None:
        for k, v in add.items():
            counters[k] = counters.get(k, 0) + v


def sweep_active(p: np.ndarray, b: np.ndarray, strips: int = 1, counters: dict | None = None) -> Pairs:
    """A line over x with the set of active boxes, kept in strips across y (one strip: a plain list)."""
    if not len(p) or not len(b):
        return _NONE, _NONE
    low, high = min(p[:, 1].min(), b[:, 2].min()), max(p[:, 1].max(), b[:, 3].max())
    width = (high - low) / strips or 1.0
    strip = lambda v: np.clip(((v - low) / width).astype(np.int64), 0, strips - 1)
    s_lo, s_hi, s_p = strip(b[:, 2]), strip(b[:, 3]), strip(p[:, 1])
    # Order at equal x: boxes open, points look, boxes close.
    kind = np.concatenate([np.zeros(len(b)), np.ones(len(p)), np.full(len(b), 2)]).astype(np.int8)
    xs = np.concatenate([b[:, 0], p[:, 0], b[:, 1]])
    who = np.concatenate([np.arange(len(b)), np.arange(len(p)), np.arange(len(b))])
    active: list[dict[int, None]] = [{} for _ in range(strips)]
    qs, ps, tests = [], [], 0
    for e in np.lexsort((kind, xs)):
        i = int(who[e])
        if kind[e] == 1:
            held = active[s_p[i]]
            if held:
                q = np.fromiter(held, np.int64, len(held))
                tests += len(q)
                q = q[(b[q, 2] <= p[i, 1]) & (b[q, 3] >= p[i, 1])]
                qs.append(q)
                ps.append(np.full(len(q), i))
        else:
            for s in range(s_lo[i], s_hi[i] + 1):
                if kind[e] == 0:
                    active[s][i] = None
                else:
                    del active[s][i]
    _count(counters, candidates=tests)
    return (np.concatenate(qs), np.concatenate(ps)) if qs else (_NONE, _NONE)


def sweep_forward(p: np.ndarray, b: np.ndarray, counters: dict | None = None) -> Pairs:
    """No active set: from each head of the two x-sorted lists, scan ahead in the other."""
    po, bo = np.argsort(p[:, 0], kind="stable"), np.argsort(b[:, 0], kind="stable")
    px, bx = p[po, 0], b[bo, 0]
    # A box comes first and scans the points from its left to its right edge ...
    # ... a point that comes first meets only boxes that begin later, so none holds it.
    return _tested(p, b, po, bo, np.searchsorted(px, bx), np.searchsorted(px, b[bo, 1], "right"), counters)


def tiles(p: np.ndarray, b: np.ndarray, per_tile: float = 25, counters: dict | None = None) -> Pairs:
    """A grid of tiles for both inputs, boxes replicated, each tile joined by the forward sweep.

    All tiles are swept at once: the tile number is the leading sort key.
    """
    if not len(p) or not len(b):
        return _NONE, _NONE
    low, high = np.minimum(p.min(0), b[:, [0, 2]].min(0)), np.maximum(p.max(0), b[:, [1, 3]].max(0))
    n = max(1, round((len(p) / per_tile) ** 0.5))
    width = np.maximum((high - low) / n, 1e-12)
    at = lambda v, d: np.clip(((v - low[d]) / width[d]).astype(np.int64), 0, n - 1)
    ptile = at(p[:, 0], 0) * n + at(p[:, 1], 1)
    x0, x1, y0, y1 = at(b[:, 0], 0), at(b[:, 1], 0), at(b[:, 2], 1), at(b[:, 3], 1)
    q, tx = _expand(x0, x1 + 1)
    r, ty = _expand(y0[q], y1[q] + 1)
    q, btile = q[r], tx[r] * n + ty
    _count(counters, copies=len(q))
    order = np.lexsort((p[:, 0], ptile))
    tile, x = ptile[order], p[order, 0]
    first, last = np.searchsorted(tile, btile), np.searchsorted(tile, btile, "right")
    # Within a tile the x-order is searched by a combined key of tile and rank.
    key = tile.astype(np.float64) * 4 + (x - low[0]) / max(high[0] - low[0], 1e-12)
    norm = lambda v: np.clip((v - low[0]) / max(high[0] - low[0], 1e-12), 0, 1)
    a = np.clip(np.searchsorted(key, btile * 4.0 + norm(b[q, 0]) - 1e-9), first, last)
    z = np.clip(np.searchsorted(key, btile * 4.0 + norm(b[q, 1]) + 1e-9, "right"), first, last)
    return _tested(p, b, order, q, a, z, counters)


def grid(p: np.ndarray, b: np.ndarray, per_cell: float = 296, bucket: int = 4, counters: dict | None = None) -> Pairs:
    """Uniform cells over the points; every cell a box meets is examined whole."""
    if not len(p) or not len(b):
        return _NONE, _NONE
    low, high = p.min(0), p.max(0)
    n = max(1, round((len(p) / per_cell) ** 0.5))
    width = np.maximum((high - low) / n, 1e-12)
    at = lambda v, d: np.clip(np.floor((v - low[d]) / width[d]).astype(np.int64), 0, n - 1)
    cell = at(p[:, 0], 0) * n + at(p[:, 1], 1)
    order = np.argsort(cell, kind="stable")
    q, tx = _expand(at(b[:, 0], 0), at(b[:, 1], 0) + 1)
    r, ty = _expand(at(b[q, 2], 1), at(b[q, 3], 1) + 1)
    q, c = q[r], tx[r] * n + ty
    lo, hi = np.searchsorted(cell[order], c), np.searchsorted(cell[order], c, "right")
    _count(counters, cells=len(q), buckets=int((-(-(hi - lo) // bucket)).sum()))
    return _tested(p, b, order, q, lo, hi, counters)


def morton(cx: np.ndarray, cy: np.ndarray) -> np.ndarray:
    def spread(v):
        v = v.astype(np.int64)
        for by, mask in ((8, 0x00FF00FF), (4, 0x0F0F0F0F), (2, 0x33333333), (1, 0x55555555)):
            v = (v | (v << by)) & mask
        return v

    return spread(cx) | (spread(cy) << 1)


def zcurve(p: np.ndarray, b: np.ndarray, bits: int = 10, max_parts: int | None = None, counters: dict | None = None) -> Pairs:
    """Points in one sorted array of curve keys; boxes become key intervals for binary search.

    Quadrants are split until inside the box, free of points, or of unit size; with `max_parts` a box with
    that many intervals is split no further, with 1 it is its smallest enclosing quadrant.
    """
    if not len(p) or not len(b):
        return _NONE, _NONE
    low, high = p.min(0), p.max(0)
    n = 1 << bits
    width = np.maximum((high - low) / n, 1e-12)
    at = lambda v, d: np.clip(np.floor((v - low[d]) / width[d]), 0, n - 1).astype(np.int64)
    z = morton(at(p[:, 0], 0), at(p[:, 1], 1))
    order = np.argsort(z, kind="stable")
    z = z[order]
    x0, x1, y0, y1 = at(b[:, 0], 0), at(b[:, 1], 0), at(b[:, 2], 1), at(b[:, 3], 1)
    q, level = np.arange(len(b)), 0
    cx, cy = np.zeros(len(b), np.int64), np.zeros(len(b), np.int64)
    done_q, done_lo, done_hi = [], [], []
    while len(q):
        size = n >> level
        ax, ay = cx * size, cy * size
        within = (ax >= x0[q]) & (ax + size - 1 <= x1[q]) & (ay >= y0[q]) & (ay + size - 1 <= y1[q])
        stop = within | (size == 1)
        if max_parts is not None:
            parts = np.bincount(q, minlength=len(b)) + np.bincount(np.concatenate(done_q) if done_q else _NONE, minlength=len(b))
            if max_parts > 1:
                stop |= parts[q] >= max_parts
        start = morton(ax, ay)
        empty = np.searchsorted(z, start) == np.searchsorted(z, start + size * size)
        stop, q0 = stop & ~empty, q
        done_q.append(q0[stop]), done_lo.append(start[stop]), done_hi.append(start[stop] + size * size)
        go = ~stop & ~empty
        q, cx, cy, level = np.repeat(q0[go], 4), np.repeat(cx[go] * 2, 4), np.repeat(cy[go] * 2, 4), level + 1
        cx, cy = cx + np.tile([0, 1, 0, 1], len(q) // 4), cy + np.tile([0, 0, 1, 1], len(q) // 4)
        size //= 2
        meet = (cx * size <= x1[q]) & (cx * size + size - 1 >= x0[q]) & (cy * size <= y1[q]) & (cy * size + size - 1 >= y0[q]) if len(q) else np.zeros(0, bool)
        if max_parts == 1 and len(q):
            # Go on only while one child holds the whole box; else the parent is the interval.
            kids = np.bincount(q[meet], minlength=len(b))
            many = np.unique(q[kids[q] > 1])
            par = go & np.isin(q0, many)
            done_q.append(q0[par]), done_lo.append(start[par]), done_hi.append(start[par] + 4 * size * size)
            meet &= kids[q] == 1
        q, cx, cy = q[meet], cx[meet], cy[meet]
    q, lo, hi = np.concatenate(done_q), np.concatenate(done_lo), np.concatenate(done_hi)
    _count(counters, intervals=len(q))
    return _tested(p, b, order, q, np.searchsorted(z, lo), np.searchsorted(z, hi), counters)


def packed(box: np.ndarray, capacity: int, fanout: int) -> tuple[np.ndarray, list[np.ndarray]]:
    """Slab packing of boxes: the order of members, and per level (leaves first) the node boxes.

    Node k of a level covers members or nodes [k * c, (k + 1) * c) of what is below.
    """
    cx, cy = box[:, 0] + box[:, 1], box[:, 2] + box[:, 3]
    leaves = max(1, -(-len(box) // capacity))
    per_slab = capacity * max(1, -(-leaves // max(1, round(leaves ** 0.5))))
    order = np.argsort(cx, kind="stable")
    slab = np.empty(len(box), np.int64)
    slab[order] = np.arange(len(box)) // per_slab
    order = np.lexsort((cy, slab))
    levels, below, c = [], box[order], capacity
    while True:
        at = np.arange(0, len(below), c)
        below = np.column_stack([np.minimum.reduceat(below[:, 0], at), np.maximum.reduceat(below[:, 1], at), np.minimum.reduceat(below[:, 2], at), np.maximum.reduceat(below[:, 3], at)])
        levels.append(below)
        if len(below) == 1:
            return order, levels
        c = fanout


def _meet(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    return (a[:, 0] <= b[:, 1]) & (a[:, 1] >= b[:, 0]) & (a[:, 2] <= b[:, 3]) & (a[:, 3] >= b[:, 2])


def _children(node: np.ndarray, c: int, n: int) -> Pairs:
    return _expand(node * c, np.minimum(node * c + c, n))


def tree_probe(p: np.ndarray, b: np.ndarray, capacity: int = 8, fanout: int = 8, qbytes: int | None = None, counters: dict | None = None) -> Pairs:
    """Every box goes down the packed tree of the points; with qbytes, on boxes quantised within their parent."""
    if not len(p) or not len(b):
        return _NONE, _NONE
    pb = p[:, [0, 0, 1, 1]]
    order, levels = packed(pb, capacity, fanout)
    q, node = np.arange(len(b)), np.zeros(len(b), np.int64)
    tests = 0
    for depth in range(len(levels) - 1, -1, -1):
        below = levels[depth - 1] if depth else pb[order]
        r, child = _children(node, fanout if depth else capacity, len(below))
        tests += len(child)
        if qbytes is None:
            hit = _meet(below[child], b[q[r]])
        else:
            hit = _quantised_meet(levels[depth][node[r]], below[child], b[q[r]], qbytes)
        q, node = q[r][hit], child[hit]
    i = order[node]
    _count(counters, box_tests=tests, candidates=len(i))
    keep = (p[i, 0] >= b[q, 0]) & (p[i, 0] <= b[q, 1]) & (p[i, 1] >= b[q, 2]) & (p[i, 1] <= b[q, 3])
    _count(counters, false_positives=int((~keep).sum()))
    return q[keep], i[keep]


def _quantised_meet(parent: np.ndarray, child: np.ndarray, query: np.ndarray, qbytes: int) -> np.ndarray:
    top = float((1 << (8 * qbytes)) - 1)
    out = np.ones(len(parent), bool)
    for lo, hi in ((0, 1), (2, 3)):
        span = np.maximum(parent[:, hi] - parent[:, lo], 1e-300)
        scale = lambda v: np.clip((v - parent[:, lo]) / span, 0, 1) * top  # noqa: E731, B023
        out &= (np.floor(scale(child[:, lo])) <= np.ceil(scale(query[:, hi]))) & (np.ceil(scale(child[:, hi])) >= np.floor(scale(query[:, lo])))
        # A query outside the parent is clipped to its border, which the exact outer test undoes.
        out &= (query[:, hi] >= parent[:, lo]) & (query[:, lo] <= parent[:, hi])
    return out


def _clipped(pn: np.ndarray, boxes: np.ndarray, capacity: int, other: np.ndarray) -> tuple[np.ndarray, np.ndarray, int]:
    """(pair, child) of the children that meet the other side's node, and the tests made."""
    pair, child = _children(pn, capacity, len(boxes))
    ok = _meet(boxes[child], other[pair])
    return pair[ok], child[ok], len(ok)


def _crossed(a: Pairs, b: Pairs) -> Pairs:
    """Every child of a with every child of b in the same pair; both are in the order of pairs."""
    lo, hi = np.searchsorted(b[0], a[0]), np.searchsorted(b[0], a[0], "right")
    row, at = _expand(lo, hi)
    return a[1][row], b[1][at]


class _Swept:
    """Boxes of a level in the order of their lower x within each parent, found by whole-number ranks."""

    def __init__(self, boxes: np.ndarray, capacity: int, x: np.ndarray):
        self.x, self.width = x, len(x) + 1
        key = np.arange(len(boxes)) // capacity * self.width + np.searchsorted(x, boxes[:, 0])
        self.order = np.argsort(key, kind="stable")
        self.key = key[self.order]

    def starts(self, parent: np.ndarray, low: np.ndarray, high: np.ndarray, closed: bool) -> Pairs:
        """(row, box) of the boxes of a parent whose lower x is in [low, high], or (low, high] if not closed."""
        lo = np.searchsorted(self.key, parent * self.width + np.searchsorted(self.x, low, "left" if closed else "right"))
        hi = np.searchsorted(self.key, parent * self.width + np.searchsorted(self.x, high, "right"))
        row, at = _expand(lo, hi)
        return row, self.order[at]


def _swept(pn: np.ndarray, bn: np.ndarray, pbox: np.ndarray, bbox: np.ndarray, capacity: int) -> Pairs:
    """Children of node pairs whose x-intervals overlap, by a forward sweep: whichever box begins later begins within the other."""
    x = np.unique(np.concatenate([pbox[:, 0], bbox[:, 0]]))
    p_side, b_side = _Swept(pbox, capacity, x), _Swept(bbox, capacity, x)
    pair, child_b = _children(bn, capacity, len(bbox))
    row, later_p = p_side.starts(pn[pair], bbox[child_b, 0], bbox[child_b, 1], True)
    first = later_p, child_b[row]
    pair, child_p = _children(pn, capacity, len(pbox))
    row, later_b = b_side.starts(bn[pair], pbox[child_p, 0], pbox[child_p, 1], False)
    return np.concatenate([first[0], child_p[row]]), np.concatenate([first[1], later_b])


def twin(p: np.ndarray, b: np.ndarray, capacity: int = 8, node_join: str = "nested", counters: dict | None = None) -> Pairs:
    """Packed trees on both sides, gone down in step.

    node_join: nested (all children of two nodes), clip (children of either side that meet the
    other's node, with each other) or sweep (children in the order of x, tested on y alone).
    Where one tree is higher, its children meet the other's node.
    """
    if not len(p) or not len(b):
        return _NONE, _NONE
    pb = p[:, [0, 0, 1, 1]]
    po, pl = packed(pb, capacity, capacity)
    bo, bl = packed(b, capacity, capacity)
    tests = visited = 0
    dp, db = len(pl) - 1, len(bl) - 1
    pn, bn = np.zeros(1, np.int64), np.zeros(1, np.int64)
    if not _meet(pl[-1], bl[-1])[0]:
        return _NONE, _NONE
    level = lambda levels, d, last: levels[d] if d >= 0 else last
    while dp >= 0 or db >= 0:
        visited += len(pn)
        take_p, take_b = dp >= db, db >= dp
        p_now, b_now = level(pl, dp, pb[po]), level(bl, db, b[bo])
        p_low, b_low = level(pl, dp - 1, pb[po]), level(bl, db - 1, b[bo])
        if take_p and take_b and node_join == "sweep":
            pn, bn = _swept(pn, bn, p_low, b_low, capacity)
            tests += len(pn)
            hit = (p_low[pn, 2] <= b_low[bn, 3]) & (p_low[pn, 3] >= b_low[bn, 2])
        elif take_p and take_b:
            if node_join == "clip":
                of_p = _clipped(pn, p_low, capacity, b_now[bn])
                of_b = _clipped(bn, b_low, capacity, p_now[pn])
                tests += of_p[2] + of_b[2]
                pn, bn = _crossed(of_p[:2], of_b[:2])
            else:
                pn, bn = _crossed(_children(pn, capacity, len(p_low)), _children(bn, capacity, len(b_low)))
            tests += len(pn)
            hit = _meet(p_low[pn], b_low[bn])
        elif take_p:
            pair, pn = _children(pn, capacity, len(p_low))
            bn = bn[pair]
            tests += len(pn)
            hit = _meet(p_low[pn], b_now[bn])
        else:
            pair, bn = _children(bn, capacity, len(b_low))
            pn = pn[pair]
            tests += len(bn)
            hit = _meet(p_now[pn], b_low[bn])
        pn, bn = pn[hit], bn[hit]
        dp, db = (dp - 1 if take_p else dp), (db - 1 if take_b else db)
    _count(counters, box_tests=tests, node_pairs=visited)
    return bo[bn], po[pn]


KERNELS: dict[str, Callable[..., Pairs]] = {
    "brute": brute, "sorted_scan": scan, "uniform_grid": grid, "zcurve": zcurve, "packed_tree": tree_probe,
    "quantised_tree": lambda p, b, qbytes=2, **o: tree_probe(p, b, qbytes=qbytes, **o),
    "sweep_list": lambda p, b, **o: sweep_active(p, b, 1, **o), "sweep_striped": lambda p, b, strips=128, **o: sweep_active(p, b, strips, **o),
    "sweep_forward": sweep_forward, "tile_merge": tiles,
    "twin_tree": twin,
}
