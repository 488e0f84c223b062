"""Space partitioning by a sampled trie, halo replication, and the parallel wrapper of the kernels."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import kernels
from ..model import BOX, PAIR, usable
from ..operators.keyed import extent
from ..session import ship

SAMPLE = 1000


@dataclass(frozen=True)
class Split:
    axis: str
    at: float
    low: Split | int
    high: Split | int


@dataclass(frozen=True)
class Leaves:
    """A trie of half planes; leaf numbers from 0."""

    root: Split | int
    count: int

    def assign(self, x: Column | str = "x", y: Column | str = "y") -> Column:
        """Leaf that holds a position."""
        c = {"x": F.col(x) if isinstance(x, str) else x, "y": F.col(y) if isinstance(y, str) else y}
        walk = lambda s: F.lit(s) if isinstance(s, int) else F.when(c[s.axis] < s.at, walk(s.low)).otherwise(walk(s.high))
        return walk(self.root)

    def cover(self, margin_x: float, margin_y: float) -> Column:
        """All leaves whose region, grown by the margins, holds the position."""
        m, none = {"x": margin_x, "y": margin_y}, F.expr("cast(array() as array<int>)")

        def walk(s):
            if isinstance(s, int):
                return F.array(F.lit(s))
            return F.concat(F.when(F.col(s.axis) - m[s.axis] <= s.at, walk(s.low)).otherwise(none), F.when(F.col(s.axis) + m[s.axis] >= s.at, walk(s.high)).otherwise(none))

        return walk(self.root)

    def met(self, margin_x: float, margin_y: float, box: tuple[str, str, str, str] = BOX) -> Column:
        """All leaves whose region, grown by the margins, meets the box in these columns."""
        m, none = {"x": margin_x, "y": margin_y}, F.expr("cast(array() as array<int>)")
        side = {"x": box[:2], "y": box[2:]}

        def walk(s):
            if isinstance(s, int):
                return F.array(F.lit(s))
            low, high = side[s.axis]
            return F.concat(F.when(F.col(low) - m[s.axis] <= s.at, walk(s.low)).otherwise(none), F.when(F.col(high) + m[s.axis] >= s.at, walk(s.high)).otherwise(none))

        return walk(self.root)

    def regions(self) -> list[tuple[int, float, float, float, float]]:
        """(leaf, xlo, xhi, ylo, yhi) of every leaf; the outer ones are unbounded."""
        out = []

        def walk(s, box):
            if isinstance(s, int):
                out.append((s, *box))
                return
            k = 0 if s.axis == "x" else 2
            walk(s.low, (*box[:k + 1], s.at, *box[k + 2:]))
            walk(s.high, (*box[:k], s.at, *box[k + 1:]))

        walk(self.root, (float("-inf"), float("inf"), float("-inf"), float("inf")))
        return sorted(out)


def fit(points: DataFrame, leaves: int, sample: int = SAMPLE) -> Leaves:
    """A trie with `leaves` leaves from a bounded sample (at least 100 points a leaf), by hash order."""
    rows = usable(points).select("x", "y", F.xxhash64("id").alias("h")).orderBy("h").limit(max(sample, 100 * leaves)).collect()
    xy = np.array([(r.x, r.y) for r in rows]).reshape(-1, 2)
    number = iter(range(leaves))

    def cut(p: np.ndarray, n: int):
        if n == 1:
            return next(number)
        spread = np.ptp(p, axis=0) if len(p) else np.zeros(2)
        k = int(spread[1] > spread[0])
        left = n // 2
        at = float(np.quantile(p[:, k], left / n)) if len(p) else 0.0
        return Split("xy"[k], at, cut(p[p[:, k] < at], left), cut(p[p[:, k] >= at], n - left))

    return Leaves(cut(xy, leaves), leaves)


def halo(points: DataFrame, leaves: Leaves, queries: DataFrame) -> DataFrame:
    """Points with every leaf that a query centred there may reach from: copies stay near the borders."""
    w, t = extent(queries)
    return usable(points).withColumn("leaf", F.explode(leaves.cover(w / 2, t / 2)))


def homed(queries: DataFrame, leaves: Leaves) -> DataFrame:
    """Queries, each in the one leaf of its centre, so no pair is found twice."""
    return queries.withColumn("qleaf", leaves.assign((F.col("xlo") + F.col("xhi")) / 2, (F.col("ylo") + F.col("yhi")) / 2))


#: Points of a space leaf, a task's worth for a kernel; small inputs have LEAST_LEAVES leaves.
ROWS_PER_LEAF, LEAST_LEAVES = 50_000, 16


def leaves_for(points: DataFrame) -> int:
    """Leaves by the counted rows, so that a task's memory does not grow with the data."""
    return max(LEAST_LEAVES, -(-points.count() // ROWS_PER_LEAF))


def kernel_join(method: str, points: DataFrame, queries: DataFrame, *, leaves: int | None = None, split: Leaves | None = None, **opts) -> DataFrame:
    """A method's kernel in every space leaf: points with their halo meet the leaf's queries in one task."""
    ship(points.sparkSession)
    split = split or fit(points, leaves or leaves_for(points))
    p = halo(points.select("id", "x", "y"), split, queries)
    q = homed(queries.select("qid", *BOX), split)
    return p.groupBy("leaf").cogroup(q.groupBy("qleaf")).applyInArrow(lambda a, b: _run(method, opts, a, b), PAIR)


def _run(method: str, opts: dict, points: pa.Table, queries: pa.Table) -> pa.Table:
    xy = np.column_stack([points["x"].to_numpy(), points["y"].to_numpy()])
    box = np.column_stack([queries[c].to_numpy() for c in BOX])
    q, i = kernels.KERNELS[method](xy, box, **opts)
    return pa.table({"qid": queries["qid"].combine_chunks().take(pa.array(q)), "pid": points["id"].combine_chunks().take(pa.array(i))})


def kernel_counters(method: str, points: DataFrame, queries: DataFrame, *, leaves: int | None = None, **opts) -> DataFrame:
    """Work counters of a method: leaf, counter, value (candidates, tests, false positives and so on)."""
    ship(points.sparkSession)
    split = fit(points, leaves or leaves_for(points))

    def run(a: pa.Table, b: pa.Table) -> pa.Table:
        count: dict = {"points": a.num_rows, "queries": b.num_rows}
        xy = np.column_stack([a["x"].to_numpy(), a["y"].to_numpy()])
        q, _ = kernels.KERNELS[method](xy, np.column_stack([b[c].to_numpy() for c in BOX]), counters=count, **opts)
        count["pairs"] = len(q)
        leaf = (a["leaf"] if a.num_rows else b["qleaf"])[0].as_py()
        return pa.table({"leaf": pa.array([leaf] * len(count), pa.int32()), "counter": list(count), "value": pa.array([int(v) for v in count.values()], pa.int64())})

    p, q = halo(points.select("id", "x", "y"), split, queries), homed(queries.select("qid", *BOX), split)
    return p.groupBy("leaf").cogroup(q.groupBy("qleaf")).applyInArrow(run, "leaf int, counter string, value long")


def parallel(method: str, points: DataFrame, queries: DataFrame, workers: int, **opts) -> DataFrame:
    """A static method on `workers` tasks at a time with four leaves each."""
    return kernel_join(method, points, queries, leaves=4 * workers, **opts)
