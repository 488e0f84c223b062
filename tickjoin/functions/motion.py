"""Linear motion in numpy: versions of objects from a log of updates, and the spans of ticks in which two of them meet.

A version is an object between two changes: from the tick `since` on, and before the tick `until`, it moves evenly.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

from .kernels import _expand

POINT, ASKS, HOME = 1, 2, 4
#: Kinds of updates that are more than new values.
INSERT, DELETE = 1, 2
OPEN = 1 << 30
#: Candidates that are tested at once.
BLOCK = 1 << 18
_FIELDS = ("x", "y", "vx", "vy")


def _numbers(t: pa.Table, name: str) -> np.ndarray:
    return t[name].to_numpy().astype(np.float64, copy=False)


def still(v: np.ndarray) -> np.ndarray:
    """Velocities; what has none stands still."""
    return np.where(np.isfinite(v), v, 0.0)


def _last(t: pa.Table) -> pa.Table:
    """The update in force for each id, in the order of the ids."""
    t = t.filter(t["id"].is_valid())
    i = t["id"].to_numpy()
    order = np.lexsort((t["seq"].to_numpy(), t["tick"].to_numpy(), i))
    i = i[order]
    return t.take(pa.array(order[np.flatnonzero(np.r_[i[1:] != i[:-1], True])] if len(i) else order))


def versions(log: pa.Table, first: int, steps: int) -> pa.Table:
    """All versions of some ids: `log` has their rows at the tick `first` (step -1) and all updates of the steps after it.

    Step k leads from tick first + k to the next: updates that are not `late` hold before the move, late ones after it.
    """
    step, late = log["step"].to_numpy(), log["late"].to_numpy(zero_copy_only=False)
    base = log.filter(pa.array(step == -1))
    ids, named, role = base["id"].fill_null(0).to_numpy(), base["id"].is_valid().to_numpy(zero_copy_only=False), base["role"].to_numpy()
    now = {f: _numbers(base, f).copy() for f in _FIELDS}
    alive, since = np.ones(len(ids), bool), np.full(len(ids), first)
    begun = {f: now[f].copy() for f in _FIELDS}
    out = []

    def put(rows: np.ndarray, until: int) -> None:
        out.append(pa.table({"id": pa.array(ids[rows], mask=~named[rows]), "role": role[rows].astype(np.int32), "since": since[rows].astype(np.int32), "until": np.full(len(rows), until, np.int32), **{f: begun[f][rows] for f in _FIELDS}}))

    def matched(u: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Objects that live and have an update, and its place."""
        if not len(u):
            return np.zeros(0, np.int64), np.zeros(0, np.int64)
        at = np.minimum(np.searchsorted(u, ids), len(u) - 1)
        rows = np.flatnonzero(alive & named & (u[at] == ids))
        return rows, at[rows]

    for k in range(steps):
        moved = False
        ups = [_last(log.filter(pa.array((step == k) & (late == w)))) for w in (False, True)]
        touched = np.union1d(*[u["id"].to_numpy() for u in ups])
        rows, _ = matched(touched)
        put(rows, first + k + 1)
        fresh = [rows]
        for u in ups:
            if moved:
                for c in "xy":
                    now[c] = now[c] + still(now["v" + c])
            moved = True
            uid, kind = u["id"].to_numpy(), u["kind"].to_numpy()
            own, at = matched(uid)
            for f in _FIELDS:
                value, given = _numbers(u, f), u[f].is_valid().to_numpy(zero_copy_only=False)
                now[f][own] = np.where(given[at], value[at], now[f][own])
            new = np.setdiff1d(np.flatnonzero(kind == INSERT), at)
            alive[own[kind[at] == DELETE]] = False
            if len(new):
                fresh.append(np.arange(len(ids), len(ids) + len(new)))
                ids, named, alive = np.r_[ids, uid[new]], np.r_[named, np.ones(len(new), bool)], np.r_[alive, np.ones(len(new), bool)]
                role, since = np.r_[role, np.full(len(new), POINT)], np.r_[since, np.zeros(len(new), np.int64)]
                now = {f: np.r_[now[f], _numbers(u, f)[new]] for f in _FIELDS}
                begun = {f: np.r_[begun[f], np.zeros(len(new))] for f in _FIELDS}
        rows = np.concatenate(fresh)
        since[rows] = first + k + 1
        for f in _FIELDS:
            begun[f][rows] = now[f][rows]
    put(np.flatnonzero(alive), OPEN)
    return pa.concat_tables(out)


class Moving:
    """Columns of versions; positions at any tick. Unknown velocities stand still, unknown positions meet nothing."""

    def __init__(self, t: pa.Table):
        self.id = t["id"].combine_chunks() if t.num_rows else pa.array([], pa.int64())
        self.role, self.since, self.until = (t[c].to_numpy() for c in ("role", "since", "until"))
        self.x, self.y = _numbers(t, "x"), _numbers(t, "y")
        self.vx, self.vy = still(_numbers(t, "vx")), still(_numbers(t, "vy"))

    def at(self, tick) -> tuple[np.ndarray, np.ndarray]:
        k = tick - self.since
        return self.x + self.vx * k, self.y + self.vy * k

    def within(self, a: int, b: int) -> tuple[np.ndarray, ...]:
        """Rows that live in [a, b], and the box over all they touch there: their place on entering it is (x, y)."""
        s, e = np.maximum(self.since, a), np.minimum(self.until - 1, b)
        (x0, y0), (x1, y1) = self.at(s), self.at(e)
        rows = np.flatnonzero((s <= e) & np.isfinite(x0) & np.isfinite(y0))
        x0, y0, x1, y1 = (v[rows] for v in (x0, y0, x1, y1))
        return rows, x0, y0, np.minimum(x0, x1), np.maximum(x0, x1), np.minimum(y0, y1), np.maximum(y0, y1)


def _near(px, py, qx, qy, hx: float, hy: float) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(box, point) places of all points in the boxes of half sides (hx, hy): strips over y, sorted on x within."""
    x0, y0 = px.min(), py.min()
    far_x, far_y = 4e-16 * (max(abs(x0), abs(px.max())) + hx), 4e-16 * (max(abs(y0), abs(py.max())) + hy)
    high = max(hy, (py.max() - y0) / (1 << 16)) or 1.0
    wide = ((px.max() - x0) * 1.001 + 8 * far_x) or 1.0
    slack = 1e-10 * wide + far_x
    strip = np.floor((py - y0) / high)
    key = strip * wide + (px - x0)
    order = np.argsort(key, kind="stable")
    key, px, py = key[order], px[order], py[order]
    low = lambda v: np.clip(np.floor(v), 0, strip.max()).astype(np.int64)
    edge = 1e-9 + far_y / high
    turn = np.argsort(np.floor((qy - y0) / high) * wide + (qx - x0))
    turn = turn[(qy[turn] + hy >= y0 - far_y) & (qy[turn] - hy <= py.max() + far_y)]
    k0, k1 = low((qy[turn] - hy - y0) / high - edge), low((qy[turn] + hy - y0) / high + edge)
    row, k = _expand(k0, k1 + 1)
    q = turn[row]
    lo = np.searchsorted(key, k * wide + np.clip(qx[q] - hx - x0, 0, None) - slack)
    hi = np.searchsorted(key, k * wide + np.clip(qx[q] + hx - x0, None, px.max() - x0) + slack, "right")
    hi = np.maximum(lo, hi)
    ends = np.cumsum(hi - lo)
    if not len(ends) or not ends[-1]:
        return
    cut = np.unique(np.searchsorted(ends, np.arange(BLOCK, ends[-1], BLOCK)) + 1)
    for c0, c1 in zip(np.r_[0, cut], np.r_[cut, len(q)], strict=True):
        r, pos = _expand(lo[c0:c1], hi[c0:c1])
        i = q[c0:c1][r]
        keep = np.flatnonzero((np.abs(py[pos] - qy[i]) <= hy) & (np.abs(px[pos] - qx[i]) <= hx))
        if len(keep):
            yield i[keep], order[pos[keep]]


def _instants(m: Moving, q, p, x, y, hx: float, hy: float) -> tuple[np.ndarray, np.ndarray]:
    """When the points come into the moving boxes and when they go, relative to the tick of the positions (x, y)."""
    first, last = np.full(len(q), -np.inf), np.full(len(q), np.inf)
    with np.errstate(divide="ignore", invalid="ignore"):
        for c, v, h in ((x, m.vx, hx), (y, m.vy, hy)):
            d, w = c[p] - c[q], v[p] - v[q]
            h = np.where(w > 0, h, -h)
            first = np.where(w != 0, np.maximum(first, (-h - d) / w), first)
            last = np.where(w != 0, np.minimum(last, (h - d) / w), last)
    return first, last


def meeting(m: Moving, hx: float, hy: float, a: int, b: int, end: int) -> Iterator[tuple[np.ndarray, ...]]:
    """(box, point, enter, leave) of every span of two versions that has a tick in [a, b]; none reaches beyond `end`.

    A pair is found at its first tick in [a, b]; its instants follow from the relative motion.
    """
    for t in range(a, b + 1):
        x, y = m.at(t)
        ok = (m.since <= t) & (m.until > t) & np.isfinite(x) & np.isfinite(y)
        ps, qs = np.flatnonzero(ok & (m.role & POINT > 0)), np.flatnonzero(ok & (m.role & ASKS > 0) & (m.role & HOME > 0))
        if not len(ps) or not len(qs):
            continue
        before = m.at(t - 1)
        for q, p in _near(x[ps], y[ps], x[qs], y[qs], hx, hy):
            q, p = qs[q], ps[p]
            t0 = np.maximum(m.since[q], m.since[p])
            if t > a:
                come = np.flatnonzero((t0 == t) | (np.abs(before[0][p] - before[0][q]) > hx) | (np.abs(before[1][p] - before[1][q]) > hy))
                q, p, t0 = q[come], p[come], t0[come]
                if not len(q):
                    continue
            first, last = _instants(m, q, p, x, y, hx, hy)
            enter = np.maximum(np.minimum(np.ceil(first), 0), t0 - t) + t if t == a else np.full(len(q), t)
            leave = np.maximum(np.minimum(np.floor(last), np.minimum(np.minimum(m.until[q], m.until[p]) - 1, end) - t), 0) + t
            yield q, p, enter.astype(np.int64), leave.astype(np.int64)
