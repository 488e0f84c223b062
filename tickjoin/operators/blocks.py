"""Points, boxes and leaves of a part meet in one task, tested in numpy blocks.

What is tested never becomes rows: a part holds its points and boxes once, whatever the number of candidates.
Results come in batches, so memory follows neither the candidates nor the pairs.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import kernels
from ..model import BOX, PAIR
from ..session import ship

#: side: 0 a point (a, b its position), 1 a box, 2 a leaf's bounds. (j, k) name the leaf of a point, or k is its curve key.
FIELDS = ("part", "side", "id", "j", "k", "a", "b", "c", "d")
POINT, QUERY, LEAF = range(3)
#: Pairs of an output batch.
PAIRS = 1 << 18


def _row(df: DataFrame, side: int, part, key, a, b, c=None, d=None, j=None, k=None) -> DataFrame:
    what = lambda v, kind: (F.lit(None) if v is None else v if isinstance(v, Column) else F.col(v)).cast(kind)
    kinds = ("long", "int", "long", "int", "long", "double", "double", "double", "double")
    return df.select(*[what(v, t).alias(n) for n, t, v in zip(FIELDS, kinds, (part, F.lit(side), key, j, k, a, b, c, d), strict=True)])


def point_rows(df: DataFrame, part, key="id", j=None, k=None) -> DataFrame:
    return _row(df, POINT, part, key, "x", "y", j=j, k=k)


def box_rows(df: DataFrame, part, side: int = QUERY, key="qid", names: tuple[str, ...] = BOX, j=None, k=None) -> DataFrame:
    """Boxes without a null corner; NaN is above all numbers, as in Spark."""
    whole = df.where(" and ".join(f"{c} is not null" for c in names))
    a, b, c, d = (F.nanvl(n, F.lit(float("inf"))) if n.endswith("hi") else F.col(n) for n in names)
    return _row(whole, side, part, key, a, b, c, d, j=j, k=k)


def met(frames: list[DataFrame], kernel, parts: int) -> DataFrame:
    """The kernel in every part; `parts` tasks, as bytes say little about the tests."""
    rows = frames[0]
    for more in frames[1:]:
        rows = rows.unionByName(more)
    ship(rows.sparkSession)
    return rows.repartition(parts, "part").groupBy("part").applyInArrow(kernel, PAIR)


def _sides(batches) -> list[pa.Table]:
    t = pa.Table.from_batches(list(batches)).combine_chunks()
    side = t["side"].to_numpy()
    return [t.take(pa.array(np.flatnonzero(side == s))).combine_chunks() for s in (POINT, QUERY, LEAF)]


def _columns(t: pa.Table, *names: str) -> list[np.ndarray]:
    return [t[n].to_numpy() for n in names]


def _batches(found, boxes: pa.Table, points: pa.Table) -> Iterator[pa.RecordBatch]:
    """Index pairs (box, point) as batches of ids."""
    qid, pid = (t["id"].combine_chunks() if t.num_rows else pa.array([], pa.int64()) for t in (boxes, points))
    qs, ps, n = [], [], 0

    def out():
        q, p = pa.array(np.concatenate(qs)), pa.array(np.concatenate(ps))
        return pa.RecordBatch.from_arrays([qid.take(q), pid.take(p)], names=["qid", "pid"])

    for q, p in found:
        qs.append(q), ps.append(p)
        n += len(q)
        if n >= PAIRS:
            yield out()
            qs, ps, n = [], [], 0
    if n:
        yield out()


def all_pairs(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Every point of the part against every box of it."""
    points, boxes, _ = _sides(batches)
    p, b = np.column_stack(_columns(points, "a", "b")), np.column_stack(_columns(boxes, "a", "b", "c", "d"))
    yield from _batches(kernels.crossed(p, b), boxes, points)


def curve(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Boxes with one interval [k, k + 4^j) of curve keys each against all points that have their key in it."""
    points, boxes, _ = _sides(batches)
    (z,), (low, up) = _columns(points, "k"), _columns(boxes, "k", "j")
    order = np.argsort(z, kind="stable")
    z, p, b = z[order], np.column_stack(_columns(points, "a", "b"))[order], np.column_stack(_columns(boxes, "a", "b", "c", "d"))
    turn = np.lexsort((low, up))
    first = np.flatnonzero(np.r_[True, (np.diff(low[turn]) != 0) | (np.diff(up[turn]) != 0)]) if len(turn) else turn
    last = np.r_[first[1:], len(turn)]
    one = turn[first]
    lo, hi = np.searchsorted(z, low[one]), np.searchsorted(z, low[one] + (np.int64(1) << (2 * up[one].astype(np.int64))))

    def found():
        much = (hi - lo) * (last - first) >= kernels.FEW
        for g in np.flatnonzero(much):
            own = turn[first[g]:last[g]]
            for q, i in kernels.crossed(p[lo[g]:hi[g]], b[own]):
                yield own[q], order[lo[g] + i]
        rest = np.repeat(~much, last - first)
        group = np.repeat(np.arange(len(first)), last - first)[rest]
        q, i = kernels._tested(p, b, np.arange(len(p)), turn[rest], lo[group], hi[group], None)
        yield q, order[i]

    yield from _batches(found(), boxes, points)


def leaves(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Leaves whose bounds meet a box, then the exact positions of their members."""
    points, boxes, bounds = _sides(batches)
    if not boxes.num_rows or not points.num_rows:
        return
    p, b = np.column_stack(_columns(points, "a", "b")), np.column_stack(_columns(boxes, "a", "b", "c", "d"))
    j, k = (np.concatenate(c) for c in zip(_columns(points, "j", "k"), _columns(bounds, "j", "k"), strict=True))
    order = np.lexsort((np.arange(len(j)) < len(p), k, j))  # a leaf's bounds come before its members
    starts = np.flatnonzero(np.r_[True, (np.diff(j[order]) != 0) | (np.diff(k[order]) != 0)])
    turn = np.argsort(b[:, 0], kind="stable")
    b = b[turn]
    xlo, xhi, ylo, yhi = b.T.copy()
    at = np.column_stack(_columns(bounds, "a", "b", "c", "d"))
    wide = float(np.max(xhi - xlo, initial=0.0))
    slack = 1e-9 * (abs(xlo[np.isfinite(xlo)]).max(initial=0.0) + abs(p[:, 0]).max(initial=0.0) + wide)

    def found():
        for s, e in zip(starts, np.r_[starts[1:], len(order)], strict=True):
            if order[s] < len(p):
                continue  # members of no leaf here
            left, right, bottom, top = at[order[s] - len(p)]
            f, t = np.searchsorted(xlo, left - wide - slack), np.searchsorted(xlo, right, "right")
            if f == t:
                continue
            hit = f + np.flatnonzero((xhi[f:t] >= left) & (ylo[f:t] <= top) & (yhi[f:t] >= bottom))
            own = order[s + 1:e]
            if not len(hit) or not len(own):
                continue
            x = xlo[hit]
            # Boxes stand in the order of their left sides, so a member's lie together; the rest of each test follows.
            lo, hi = np.searchsorted(x, p[own, 0] - wide - slack), np.searchsorted(x, p[own, 0], "right")
            ends = np.cumsum(hi - lo)
            cut = np.searchsorted(ends, np.arange(kernels.BLOCK, ends[-1], kernels.BLOCK)) + 1
            for c0, c1 in zip(np.r_[0, cut], np.r_[cut, len(own)], strict=True):
                m, pos = kernels._expand(lo[c0:c1], hi[c0:c1])
                i, q = own[c0 + m], hit[pos]
                keep = (p[i, 0] >= xlo[q]) & (p[i, 0] <= xhi[q]) & (p[i, 1] >= ylo[q]) & (p[i, 1] <= yhi[q])
                if keep.any():
                    yield turn[q[keep]], i[keep]

    yield from _batches(found(), boxes, points)
