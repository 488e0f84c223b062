"""Moving index methods: a time-parameterised tree and a dual-space tree.

Both keep a table of objects with a reference position and velocity, and a table of leaves with
bounds that move. A timeslice query finds the leaves whose bounds at that tick meet its box, then
refines on exact positions. The moving tree is sharded by a hash of the id (points never migrate) and
writes its members anew with each batch, its leaf bounds where touched. The dual tree keeps runs that are
written once, so a batch writes about its own rows.
"""

from __future__ import annotations

from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import BOX
from ..plans.partition import fit, homed
from ..plans.updates import last_of_each
from ..session import ship, small, staged
from . import blocks
from .keyed import extent

STATE = "id long, x double, y double, vx double, vy double, ref int, shard int, leaf long"
BOUNDS = "shard int, leaf long, ref int, xlo double, xhi double, ylo double, yhi double, vxlo double, vxhi double, vylo double, vyhi double, n long"


@dataclass
class MovingTree:
    members: DataFrame
    leaves: DataFrame
    tick: int
    born: int
    shards: int
    capacity: int
    lifetime: int
    tighten: bool
    split: str

    def frames(self) -> list[DataFrame]:
        return [self.members, self.leaves]


def _bounds_of(x: np.ndarray, tick: int) -> list[float]:
    """Bounds at `tick` of rows (x, y, vx, vy, ref)."""
    px, py = x[:, 0] + x[:, 2] * (tick - x[:, 4]), x[:, 1] + x[:, 3] * (tick - x[:, 4])
    return [px.min(), px.max(), py.min(), py.max(), x[:, 2].min(), x[:, 2].max(), x[:, 3].min(), x[:, 3].max()]


def integral(b: np.ndarray, horizon: float) -> tuple[np.ndarray, np.ndarray]:
    """Area and perimeter of bounds (.., 8), integrated over the horizon."""
    wx, wy, gx, gy = b[..., 1] - b[..., 0], b[..., 3] - b[..., 2], b[..., 5] - b[..., 4], b[..., 7] - b[..., 6]
    t = horizon
    return wx * wy * t + (wx * gy + wy * gx) * t**2 / 2 + gx * gy * t**3 / 3, 2 * ((wx + wy) * t + (gx + gy) * t**2 / 2)


def _overlap(a: np.ndarray, b: np.ndarray, horizon: float, steps: int = 8) -> float:
    """Shared area of two moving bounds, integrated by the midpoint rule."""
    total = 0.0
    for t in (np.arange(steps) + 0.5) * horizon / steps:
        side = [min(a[i + 1] + a[i + 5] * t, b[i + 1] + b[i + 5] * t) - max(a[i] + a[i + 4] * t, b[i] + b[i + 4] * t) for i in (0, 2)]
        total += max(side[0], 0) * max(side[1], 0) * horizon / steps
    return total


def _cut(x: np.ndarray, tick: int, horizon: float, style: str) -> np.ndarray:
    """Which rows of an overfull leaf go to the new one.

    `plain` halves along the wider axis of the present bounds. `star` tries the orders by
    position and by velocity on both axes: least perimeter integral picks the order, least overlap
    integral (then area) the cut.
    """
    pos = x[:, :2] + x[:, 2:4] * (tick - x[:, 4:5])
    keys = [pos[:, 0], pos[:, 1]]
    half = len(x) // 2
    if style == "plain":
        order = np.argsort(keys[int(np.ptp(keys[1]) > np.ptp(keys[0]))], kind="stable")
        out = np.zeros(len(x), bool)
        out[order[half:]] = True
        return out
    best = None
    least = max(1, int(0.4 * len(x)))
    at = np.unique(np.linspace(least, len(x) - least, 5).astype(int))
    for key in (*keys, x[:, 2], x[:, 3]):
        order = np.argsort(key, kind="stable")
        halves = [(np.array(_bounds_of(x[order[:k]], tick)), np.array(_bounds_of(x[order[k:]], tick))) for k in at]
        rim = sum(integral(a, horizon)[1] + integral(b, horizon)[1] for a, b in halves)
        if best is None or rim < best[0]:
            cost = [(_overlap(a, b, horizon), integral(a, horizon)[0] + integral(b, horizon)[0]) for a, b in halves]
            best = rim, order[at[min(range(len(at)), key=cost.__getitem__)]:]
    out = np.zeros(len(x), bool)
    out[best[1]] = True
    return out


def _pack_shard(x: np.ndarray, capacity: int) -> np.ndarray:
    """Leaf numbers by slabs of x, then y."""
    if not len(x):
        return np.zeros(0, np.int64)
    leaves = -(-len(x) // capacity)
    per = capacity * max(1, round(leaves / max(1, round(leaves**0.5))))
    order = np.argsort(x[:, 0], kind="stable")
    slab = np.empty(len(x), np.int64)
    slab[order] = np.arange(len(x)) // per
    order = np.lexsort((x[:, 1], slab))
    leaf = np.empty(len(x), np.int64)
    leaf[order] = np.arange(len(x)) // capacity
    return leaf


def _members(ids, x, shard, leaf) -> pa.Table:
    return pa.table({"id": pa.array(ids, pa.int64()), "x": x[:, 0], "y": x[:, 1], "vx": x[:, 2], "vy": x[:, 3], "ref": pa.array(x[:, 4].astype(np.int32)), "shard": pa.array(np.full(len(x), shard, np.int32)), "leaf": pa.array(leaf, pa.int64())})


def _matrix(t: pa.Table) -> np.ndarray:
    return np.column_stack([t[c].to_numpy().astype(float) for c in ("x", "y", "vx", "vy", "ref")]).reshape(-1, 5)


def _leaf_table(members: DataFrame, tick: int) -> DataFrame:
    dt = F.lit(tick) - F.col("ref")
    px, py = F.col("x") + F.col("vx") * dt, F.col("y") + F.col("vy") * dt
    return members.groupBy("shard", "leaf").agg(
        F.lit(tick).cast("int").alias("ref"), F.min(px).alias("xlo"), F.max(px).alias("xhi"), F.min(py).alias("ylo"), F.max(py).alias("yhi"),
        F.min("vx").alias("vxlo"), F.max("vx").alias("vxhi"), F.min("vy").alias("vylo"), F.max("vy").alias("vyhi"), F.count(F.lit(1)).alias("n"))


def _shard(n: int):
    return F.pmod(F.xxhash64("id"), F.lit(n)).cast("int").alias("shard")


#: Objects of a shard, which one task holds; small inputs have LEAST_SHARDS shards.
ROWS_PER_SHARD, LEAST_SHARDS = 50_000, 8


def open_tree(objects: DataFrame, tick: int = 0, *, shards: int | None = None, capacity: int = 68, lifetime: int = 60, tighten: bool = True, split: str = "star") -> MovingTree:
    """shards None: by the counted rows, so that a task's memory does not grow with the data."""
    ship(objects.sparkSession)
    shards = shards or max(LEAST_SHARDS, -(-objects.count() // ROWS_PER_SHARD))

    def build(t: pa.Table) -> pa.Table:
        x = _matrix(t)
        return _members(t["id"].combine_chunks(), x, t["shard"][0].as_py(), _pack_shard(x, capacity))

    o = objects.select("id", "x", "y", "vx", "vy", F.lit(tick).cast("int").alias("ref"), _shard(shards))
    members = staged(o.groupBy("shard").applyInArrow(build, STATE), "moving")
    return MovingTree(members, staged(_leaf_table(members, tick), "leaves"), tick, tick, shards, capacity, lifetime, tighten, split)


def apply_tree(s: MovingTree, updates: DataFrame, tick: int) -> MovingTree:
    """State after a batch of updates; `tick` is the greatest tick in it.

    A changed object leaves its leaf (found by id) and enters the leaf of its shard whose
    integrated area grows least; overfull leaves are split. With `tighten` the bounds of touched
    leaves are taken anew, otherwise they only grow. After `lifetime` ticks the tree is rebuilt.
    """
    horizon, capacity, style = float(s.lifetime), s.capacity, s.split
    u = last_of_each(updates).select("id", "kind", "x", "y", "vx", "vy", F.col("tick").alias("ref"), _shard(s.shards))

    def change(old: pa.Table, new: pa.Table) -> pa.Table:
        if not new.num_rows:
            return old.append_column("touched", pa.array(np.zeros(old.num_rows, bool)))
        shard = new["shard"][0].as_py()
        kind, nid = np.array(new["kind"].to_pylist()), new["id"].to_numpy()
        oid, ox, leaf = old["id"].to_numpy(), _matrix(old), old["leaf"].to_numpy()
        enter = (kind == "insert") | ((kind != "delete") & np.isin(nid, oid))
        gone = np.isin(oid, nid[enter | (kind == "delete")])
        touched = set(leaf[gone].tolist())
        ids, x, at = oid[~gone], ox[~gone], leaf[~gone]
        nx = _matrix(new)[enter]
        names = np.unique(at)
        if not len(names):
            place = _pack_shard(nx, capacity)
        else:
            order = np.argsort(at, kind="stable")
            cuts = np.searchsorted(at[order], names)
            dt = tick - x[order, 4]
            px, py = x[order, 0] + x[order, 2] * dt, x[order, 1] + x[order, 3] * dt
            low, high = np.minimum.reduceat, np.maximum.reduceat
            b = np.column_stack([low(px, cuts), high(px, cuts), low(py, cuts), high(py, cuts), low(x[order, 2], cuts), high(x[order, 2], cuts), low(x[order, 3], cuts), high(x[order, 3], cuts)])
            area = integral(b, horizon)[0]
            place = np.zeros(len(nx), np.int64)
            for i in range(0, len(nx), 512):
                p = nx[i:i + 512]
                own = np.column_stack([p[:, 0] + p[:, 2] * (tick - p[:, 4]), p[:, 1] + p[:, 3] * (tick - p[:, 4]), p[:, 2], p[:, 3]])
                grown = np.empty((len(p), len(b), 8))
                for k, c in enumerate((0, 0, 1, 1, 2, 2, 3, 3)):
                    grown[:, :, k] = (np.minimum if k % 2 == 0 else np.maximum)(own[:, None, c], b[None, :, k])
                place[i:i + 512] = names[(integral(grown, horizon)[0] - area).argmin(1)]
        ids, x, at = np.concatenate([ids, nid[enter]]), np.concatenate([x, nx]), np.concatenate([at, place])
        touched |= set(place.tolist())
        top = int(max(at.max(initial=-1), leaf.max(initial=-1))) + 1  # beyond leaves that the batch emptied, too
        size = np.bincount(at, minlength=top)
        todo = [k for k in touched if size[k] > capacity]
        while todo:
            k = todo.pop()
            rows = np.flatnonzero(at == k)
            out = rows[_cut(x[rows], tick, horizon, style)]
            at[out] = top
            touched.add(top)
            todo += [j for j, held in ((k, len(rows) - len(out)), (top, len(out))) if held > capacity]
            top += 1
        t = _members(ids, x, shard, at)
        return t.append_column("touched", pa.array(np.isin(at, list(touched))))

    empty_new = u.groupBy(F.col("shard").alias("ushard"))
    members = staged(s.members.groupBy("shard").cogroup(empty_new).applyInArrow(change, STATE + ", touched boolean"), "moving")
    if tick - s.born >= s.lifetime:
        moved = members.select("id", *[(F.col(c) + F.col("v" + c) * (F.lit(tick) - F.col("ref"))).alias(c) for c in "xy"], "vx", "vy")
        return open_tree(moved, tick, shards=s.shards, capacity=capacity, lifetime=s.lifetime, tighten=s.tighten, split=style)
    keep = members.drop("touched")
    if s.tighten:
        hot = members.where("touched").select("shard", "leaf").distinct()
        fresh = _leaf_table(keep.join(hot, ["shard", "leaf"], "left_semi"), tick)
        leaves = s.leaves.join(hot, ["shard", "leaf"], "left_anti").join(keep.select("shard", "leaf").distinct(), ["shard", "leaf"], "left_semi").select(*fresh.columns).unionByName(fresh)
    else:
        leaves = _grown(s.leaves, _leaf_table(keep, tick), tick)
    return replace(s, members=keep, leaves=staged(leaves, "leaves"), tick=tick)


def _grown(old: DataFrame, now: DataFrame, tick: int) -> DataFrame:
    """Old bounds carried to `tick` and widened to hold the present members; they never shrink."""
    o = bounds_at(old, tick).select(F.col("shard").alias("_s"), F.col("leaf").alias("_l"), *[F.col(c).alias("_" + c) for c in (*BOX, "vxlo", "vxhi", "vylo", "vyhi")])
    j = now.join(o, (F.col("shard") == F.col("_s")) & (F.col("leaf") == F.col("_l")), "left")
    wide = [(F.least if c.endswith("lo") else F.greatest)(c, "_" + c).alias(c) for c in (*BOX, "vxlo", "vxhi", "vylo", "vyhi")]
    return j.select("shard", "leaf", "ref", *wide, "n")


def bounds_at(leaves: DataFrame, tick: int) -> DataFrame:
    dt = F.lit(tick) - F.col("ref")
    return leaves.select("shard", "leaf", F.lit(tick).cast("int").alias("ref"), *[(F.col(c) + F.col("v" + c) * dt).alias(c) for c in BOX], "vxlo", "vxhi", "vylo", "vyhi", "n")


#: Boxes of a region, which one task holds; small inputs have LEAST_REGIONS regions.
BOXES_PER_REGION, LEAST_REGIONS = 25_000, 8


def _refined(leaves: DataFrame, members: DataFrame, queries: DataFrame) -> DataFrame:
    """Pairs of boxes and members, both at one tick, by the leaves (j, k) whose bounds (axlo ..) meet a box.

    A hash of the id says nothing of space, so a box meets many leaves: rows (leaf, box) outgrow any input. Boxes stay in
    one region of space each, a leaf and its members go to the regions that boxes may reach it from, and both tests are made there.
    """
    queries = queries.select("qid", *BOX)
    middle = queries.select(F.col("qid").alias("id"), ((F.col("xlo") + F.col("xhi")) / 2).alias("x"), ((F.col("ylo") + F.col("yhi")) / 2).alias("y"))
    count = max(LEAST_REGIONS, -(-queries.count() // BOXES_PER_REGION))
    regions, (w, t) = fit(middle, count), extent(queries)
    q = homed(queries, regions)
    near = leaves.withColumn("part", F.explode(regions.met(w / 2, t / 2, ("axlo", "axhi", "aylo", "ayhi"))))
    m = members.join(near.select("j", "k", "part"), ["j", "k"])
    bounds = blocks.box_rows(near.withColumn("none", F.lit(None)), "part", blocks.LEAF, "none", ("axlo", "axhi", "aylo", "ayhi"), "j", "k")
    return blocks.met([blocks.point_rows(m, "part", j="j", k="k"), bounds, blocks.box_rows(q, "qleaf")], blocks.leaves, count)


def join_tree(s: MovingTree, queries: DataFrame, at_tick: int) -> DataFrame:
    """Timeslice join at a tick at or after the state's."""
    b = bounds_at(s.leaves, at_tick).select(F.col("shard").alias("j"), F.col("leaf").alias("k"), *[F.col(c).alias("a" + c) for c in BOX])
    dt = F.lit(at_tick) - F.col("ref")
    m = s.members.select(F.col("shard").alias("j"), F.col("leaf").alias("k"), "id", *[(F.col(c) + F.col("v" + c) * dt).alias(c) for c in "xy"])
    return _refined(b, m, queries)


# The dual-space tree ---------------------------------------------------------------------------


@dataclass(frozen=True)
class Run:
    """Objects entered into the tree of one epoch up to a tick; written once with its leaf table and never changed."""

    members: DataFrame  # id, rx, ry, vx, vy, level, key
    leaves: DataFrame  # level, key, n, bounds of rx, ry, vx, vy
    epoch: int
    ver: int
    n: int


@dataclass(frozen=True)
class Touched:
    """Ids with the last tick that updated them; rows of older runs are void for them."""

    ids: DataFrame  # id, at
    newest: int
    n: int


@dataclass
class DualTree:
    """Two epochs of runs, of which the sizes about double from the newest back, and the ids that void older rows.

    A tick writes its own rows and, now and then, merges runs of like size, so a row is
    rewritten a logarithmic number of times and a small batch costs little. `written` is the number of
    rows that the last batch wrote.
    """

    runs: tuple[Run, ...]
    touched: tuple[Touched, ...]
    tick: int
    lifetime: int
    leaf: int
    depth: int | None
    space: tuple[float, float, float]
    top_speed: float
    written: int = 0

    def frames(self) -> list[DataFrame]:
        return [f for r in self.runs for f in (r.members, r.leaves)] + [t.ids for t in self.touched]


#: Levels at most: four bits of a 63-bit key each.
DEEPEST = 15


def _fine(s: DualTree, depth: int):
    """Cell of the 4-D point on the deepest level, four bits a level, so that an upper cell is a prefix."""
    low, high, v = *s.space[:2], s.top_speed
    n = 1 << depth
    code = F.lit(0).cast("long")
    for k, (c, a, b) in enumerate((("rx", low, high), ("ry", low, high), ("vx", -v, v), ("vy", -v, v))):
        axis = F.least(F.greatest(F.floor((F.col(c) - a) * (n / (b - a))), F.lit(0)), F.lit(n - 1)).cast("long")
        for bit in range(depth):
            code = code.bitwiseOR(F.shiftleft(F.shiftright(axis, bit).bitwiseAND(F.lit(1).cast("long")), 4 * bit + k))
    return code


def _run(s: DualTree, rows: DataFrame, epoch: int, ver: int, n: int) -> Run:
    """Rows (id, rx, ry, vx, vy) as a run: each with the first level on which its cell holds at most `leaf` of them.

    The deepest level follows from the number of rows; a cell overfull there stays whole. Cells
    are counted once on the deepest level and added up; a cell is overfull on a level only if it is on all
    levels above, so a leaf's level is the number of its overfull ancestors.
    """
    depth = s.depth or 1
    if s.depth is None:
        while depth < DEEPEST and 16 ** (depth - 1) * s.leaf < n:
            depth += 1
    cells = rows.groupBy(_fine(s, depth).alias("cell")).agg(F.count(F.lit(1)).alias("n"))  # one exchange, used by every level
    level, leveled = F.lit(int(n > s.leaf)), cells
    for k in range(1, depth):
        up = F.shiftright("cell", 4 * (depth - k))
        over = cells.groupBy(up.alias(f"o{k}")).agg(F.sum("n").alias("of")).where(F.col("of") > s.leaf).drop("of")
        leveled = leveled.join(small(over, 16**k), up == F.col(f"o{k}"), "left")
        level = level + F.col(f"o{k}").isNotNull().cast("int")
    leveled = leveled.select("cell", level.alias("level")).select("cell", "level", F.expr(f"shiftright(cell, 4 * ({depth} - level))").alias("key"))
    m = rows.withColumn("cell", _fine(s, depth)).join(leveled, "cell").select("id", "rx", "ry", "vx", "vy", "level", "key")
    m = staged(m, "dual")
    bounds = [f(c).alias(c + e) for c in ("rx", "ry", "vx", "vy") for f, e in ((F.min, "lo"), (F.max, "hi"))]
    return Run(m, staged(m.groupBy("level", "key").agg(F.count(F.lit(1)).alias("n"), *bounds), "leaves"), epoch, ver, n)


def _at_reference(df: DataFrame, tick: int) -> DataFrame:
    """Objects with a position at `ref`, as 4-D points at an epoch's reference tick."""
    back = F.lit(tick) - F.col("ref")
    return df.select("id", *[(F.col(c) + F.col("v" + c) * back).alias("r" + c) for c in "xy"], "vx", "vy")


def open_dual(objects: DataFrame, tick: int = 0, *, lifetime: int = 2, leaf: int = 64, depth: int | None = None, space: tuple[float, float, float], top_speed: float) -> DualTree:
    """space: (low, high, margin) of positions at reference ticks; top_speed bounds each component; depth None: from the number of rows."""
    s = DualTree((), (), tick, lifetime, leaf, depth, space, top_speed)
    epoch = tick // lifetime
    rows = _at_reference(objects.select("id", "x", "y", "vx", "vy", F.lit(tick).alias("ref")), epoch * lifetime)
    n = objects.count()
    return replace(s, runs=(_run(s, rows, epoch, tick, n),), written=n)


def _voids(s: DualTree, ver: int) -> list[DataFrame]:
    """Ids updated after a version, hinted where few."""
    return [small(t.ids.where(F.col("at") > ver).select("id"), t.n) for t in s.touched if t.newest > ver]


def _live(s: DualTree, run: Run) -> DataFrame:
    """A run's rows that no later batch updated."""
    m = run.members
    for ids in _voids(s, run.ver):
        m = m.join(ids, "id", "left_anti")
    return m


def _all(frames: list[DataFrame]) -> DataFrame:
    out = frames[0]
    for more in frames[1:]:
        out = out.unionByName(more)
    return out


def _noted(s: DualTree, ids: DataFrame, tick: int, n: int) -> tuple[Touched, ...]:
    """The touched ids with a written batch's, merged with those of like number before; what voids no run is dropped."""
    oldest = min((r.ver for r in s.runs), default=tick)
    kept, ids = [t for t in s.touched if t.newest > oldest], ids.select("id", F.lit(tick).alias("at"))
    merged = []
    while kept and kept[-1].n <= 2 * n:
        merged.append(kept.pop())
        n += merged[-1].n
    if merged:
        ids = staged(_all([ids, *[t.ids for t in merged]]).groupBy("id").agg(F.max("at").alias("at")), "touched")
    return (*kept, Touched(ids, tick, n))


def apply_dual(s: DualTree, updates: DataFrame, tick: int) -> DualTree:
    """Changed objects leave the tree they are in and enter that of the present epoch.

    Leaving is a note of the id, entering a new run; runs of the present epoch of at most
    twice the rows gathered so far are merged into it. The tree two epochs back is emptied: objects in it
    that were not updated enter the present one, at its reference tick.
    """
    now = tick // s.lifetime
    u = staged(last_of_each(updates).select("id", "kind", "x", "y", "vx", "vy", F.col("tick").alias("ref")), "batch")
    n = u.count()
    here = [_live(s, r).select("id") for r in s.runs]
    known = u.where("kind = 'insert'")
    if here:
        known = known.unionByName(u.where("kind not in ('insert', 'delete')").join(_all(here), "id", "left_semi"))
    if n:
        s = replace(s, touched=_noted(s, u, tick, n))
    parts = [_at_reference(known, now * s.lifetime)]
    keep, total = [], n
    for r in s.runs:
        if r.epoch < now - 1:
            later = (now - r.epoch) * s.lifetime
            parts.append(_live(s, r).select("id", *[(F.col("r" + c) + F.col("v" + c) * later).alias("r" + c) for c in "xy"], "vx", "vy"))
            total += r.n
        else:
            keep.append(r)
    if not total:
        return replace(s, tick=tick, written=0)
    while keep and keep[-1].epoch == now and keep[-1].n <= 2 * total:
        r = keep.pop()
        parts.append(_live(s, r).select("id", "rx", "ry", "vx", "vy"))
        total += r.n
    rows = staged(_all(parts), "entered")
    written = rows.count()
    return replace(s, runs=(*keep, _run(s, rows, now, tick, written)), tick=tick, written=written)


def join_dual(s: DualTree, queries: DataFrame, at_tick: int) -> DataFrame:
    """All runs of both trees are asked: leaves whose region at the tick meets a box, then the exact positions of rows that are not void."""
    leaves, members = [], []
    j, k = lambda i: (F.col("level") + i * (DEEPEST + 1)).cast("int").alias("j"), F.col("key").alias("k")
    for i, r in enumerate(s.runs):
        dt = at_tick - r.epoch * s.lifetime
        # Corners of the (velocity, position) plane at dt, which is negative before the reference tick.
        slow, fast = ("lo", "hi") if dt >= 0 else ("hi", "lo")
        edge = lambda c, e, v, dt=dt: (F.col(f"r{c}{e}") + F.col(f"v{c}{v}") * dt).alias(f"a{c}{e}")
        leaves.append(r.leaves.select(j(i), k, edge("x", "lo", slow), edge("x", "hi", fast), edge("y", "lo", slow), edge("y", "hi", fast)))
        members.append(_live(s, r).select(j(i), k, "id", *[(F.col("r" + c) + F.col("v" + c) * dt).alias(c) for c in "xy"]))
    return _refined(_all(leaves), _all(members), queries)
