"""The tick loop: query phase, then update phase; static methods build each tick, moving ones once."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .. import sinks
from ..metrics import Ledger
from ..operators import moving
from ..session import mark, release, staged
from .updates import applied, for_static


class Static:
    """A static join as a method of the loop: the build is part of its plan, told velocities as positions.

    Its update phase is the base update: the deletes and inserts of the tick are written, and the
    objects that the next tick builds from are those after them.
    """

    def __init__(self, name: str, join: Callable[[DataFrame, DataFrame], DataFrame]):
        self.name, self._join = name, join

    def begin(self, objects: DataFrame, tick: int) -> None:
        self.points = objects

    def join(self, queries: DataFrame, tick: int) -> DataFrame:
        return self._join(self.points.select("id", "x", "y"), queries)

    def apply(self, updates: DataFrame, tick: int) -> None:
        self.rewritten = staged(for_static(updates), "rewritten")
        self.points = staged(applied(self.points.select("id", "x", "y", "vx", "vy"), updates), "base")

    def frames(self) -> list[DataFrame]:
        return [self.points]


class Moving:
    """A moving index as a method of the loop."""

    def __init__(self, name: str, kind: str, **opts):
        self.name, self.opts, self.state = name, opts, None
        self._open, self._apply, self._join = {"tree": (moving.open_tree, moving.apply_tree, moving.join_tree), "dual": (moving.open_dual, moving.apply_dual, moving.join_dual)}[kind]

    def begin(self, objects: DataFrame, tick: int) -> None:
        if self.state is None:
            self.state = self._open(objects.select("id", "x", "y", "vx", "vy"), tick, **self.opts)

    def join(self, queries: DataFrame, tick: int) -> DataFrame:
        return self._join(self.state, queries, tick)

    def apply(self, updates: DataFrame, tick: int) -> None:
        self.state = self._apply(self.state, updates, tick + 1)

    def frames(self) -> list[DataFrame]:
        return self.state.frames()


class Replay:
    """A stored trace as a workload: its objects, and at each tick its queries and updates."""

    name, seed = "trace", ""

    def __init__(self, trace, side: float | None = None):
        self.trace, self.objects, self.side = trace, trace.objects(), side

    def queries(self, at: DataFrame, rate: float = 0.5, tick: int = 0) -> DataFrame:
        return self.trace.queries(tick)

    def step(self, at: DataFrame, tick: int, rate: float = 0.5) -> tuple[DataFrame, DataFrame]:
        ups = self.trace.updates(tick)
        fresh = applied(at, ups.where(F.col("tick") <= tick))
        moved = fresh.withColumn("x", F.col("x") + F.col("vx")).withColumn("y", F.col("y") + F.col("vy"))
        return staged(applied(moved, ups.where(F.col("tick") > tick)), "replayed"), ups


def run(workload, methods: list, ticks: int, *, q_rate: float = 0.5, u_rate: float = 0.5, sink: Callable[[DataFrame], object] = sinks.count, ledger: Ledger | None = None) -> tuple[Ledger, list[dict]]:
    """All methods over one trace of any workload: objects, queries(at, rate, tick) and step(at, tick, rate).

    Each tick's state is committed to the shared folder, and what only the tick before needed is
    removed: the end hook.
    """
    ledger = ledger or Ledger(f"seed{getattr(workload, 'seed', '') or '0'}", getattr(workload, "name", "uniform"))
    objects, results, spark = workload.objects, [], workload.objects.sparkSession
    began = mark()
    for t in range(ticks):
        queries = staged(workload.queries(objects, q_rate, t), "queries")
        out = {}
        for m in methods:
            with ledger.phase(m.name, t, "build"):
                m.begin(objects, t)
            with ledger.phase(m.name, t, "query"):
                out[m.name] = sink(m.join(queries, t))
        results.append(out)
        objects, updates = workload.step(objects, t, u_rate)
        for m in methods:
            with ledger.phase(m.name, t, "update"):
                m.apply(updates, t)
        if not any(isinstance(v, DataFrame) for v in out.values()):
            # The end hook: what was staged for this tick and no method keeps is removed.
            release(spark, began, mark(), [objects, updates, *(f for m in methods for f in m.frames())])
    return ledger, results
