"""The experiments: each sweeps its parameter and returns ledger rows (method, parameter, phase seconds, counters).

Work counters stand in for the processor profile: candidates, box tests, false positives, copies.
Every timed row also holds what Spark counted for it: executor CPU, garbage collection, bytes
read, shuffled and spilled. Seconds are of one Spark application and are not comparable with a
single-threaded program.
"""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .metrics import profile
from .model import LEDGER
from .functions.draw import chosen
from .operators import all_events, keyed, moving, predict, trees
from .plans import partition, updates
from .session import mark, release, staged
from .sinks import discard
from .workloads import fish, gaussian, network, uniform

Join = Callable[[DataFrame, DataFrame], DataFrame]


class _Log:
    def __init__(self, spark: SparkSession, experiment: str):
        self.spark, self.experiment, self.rows = spark, experiment, []

    def time(self, method: str, at: float, work: Callable[[], object], phase: str = "query", **metrics: float):
        began = time.perf_counter()
        with profile(self.spark) as took:
            out = work()
            seconds = time.perf_counter() - began
        self.rows.append((self.experiment, method, str(at), 0, phase, seconds, took | {k: float(v) for k, v in metrics.items()}))
        return out

    def count(self, method: str, at: float, counters: DataFrame) -> None:
        got = {r.counter: float(r.v) for r in counters.groupBy("counter").agg(F.sum("value").alias("v")).collect()}
        self.rows.append((self.experiment, method, str(at), 0, "work", 0.0, got))

    def frame(self) -> DataFrame:
        return self.spark.createDataFrame(self.rows, LEDGER)


def static_methods(u: uniform.Uniform) -> dict[str, Join]:
    return {
        "packed_tree": trees.packed_tree, "quantised_tree": trees.quantised_tree, "zcurve": lambda p, q: keyed.zcurve(p, q, space=(0, 0, u.side)),
        "uniform_grid": keyed.uniform_grid, "sorted_scan": keyed.sorted_scan, "sweep_list": lambda p, q: partition.kernel_join("sweep_list", p, q),
        "sweep_striped": keyed.striped, "tile_merge": lambda p, q: keyed.tile_merge(p, q, tile=keyed.tile_sides(u.n, u.side), tiles_per_row=max(1, round((u.n / 25) ** 0.5))),
        "twin_tree": trees.twin_tree,
    }


KERNEL_NAMES = ("packed_tree", "quantised_tree", "zcurve", "uniform_grid", "sorted_scan", "sweep_list", "sweep_striped", "sweep_forward", "tile_merge", "twin_tree")


def _uniform(spark, sf, n=50_000, preset="uniform"):
    u = uniform.build(spark, sf, preset, n if preset == "uniform" else None)
    return u, u.queries(u.objects)


def _sweep(name: str, method: str, values, option: str):
    """An experiment over one kernel option: time and work counters."""

    def run(spark: SparkSession, sf: str) -> DataFrame:
        log, (u, q) = _Log(spark, name), _uniform(spark, sf)
        for v in values:
            log.time(method, v, lambda v=v: discard(partition.kernel_join(method, u.objects, q, **{option: v})))
            log.count(method, v, partition.kernel_counters(method, u.objects, q, **{option: v}))
        return log.frame()

    return run


def e1(spark, sf) -> DataFrame:
    """Node capacity, and bytes of quantised keys."""
    log, (u, q) = _Log(spark, "e1"), _uniform(spark, sf)
    for c in (4, 8, 16, 32, 64, 128, 256):
        log.count("packed_tree", c, partition.kernel_counters("packed_tree", u.objects, q, capacity=c, fanout=c))
        for b in (1, 2, 4):
            log.count(f"quantised_{b}b", c, partition.kernel_counters("quantised_tree", u.objects, q, capacity=c, fanout=c, qbytes=b))
    return log.frame()


def e2(spark, sf) -> DataFrame:
    """Work of the two trees on the medium workload."""
    log, (u, q) = _Log(spark, "e2"), _uniform(spark, sf, preset="medium")
    for m in ("packed_tree", "quantised_tree"):
        log.count(m, u.n, partition.kernel_counters(m, u.objects, q, leaves=64))
    return log.frame()


def e4(spark, sf) -> DataFrame:
    log, (u, q) = _Log(spark, "e4"), _uniform(spark, sf)
    for parts in (None, 64, 16, 8, 4, 1):
        log.count("zcurve", parts or 0, partition.kernel_counters("zcurve", u.objects, q, max_parts=parts))
    return log.frame()


def e7(spark, sf) -> DataFrame:
    log, (u, q) = _Log(spark, "e7"), _uniform(spark, sf)
    for c in (8, 16, 32):
        for j in ("nested", "clip", "sweep"):
            log.count(f"twin_{j}", c, partition.kernel_counters("twin_tree", u.objects, q, capacity=c, node_join=j))
    return log.frame()


MOVING = {"moving_tree": (moving.open_tree, moving.apply_tree, moving.join_tree), "dual_tree": (moving.open_dual, moving.apply_dual, moving.join_dual)}


def _options(name: str, w) -> dict:
    """A moving method's options on a workload: the space and top speed that the dual tree must know."""
    if name == "moving_tree":
        return {"lifetime": w.preset.lifetime_moving} if hasattr(w, "preset") else {}
    preset = getattr(w, "preset", None)
    # Hotspots have no walls: their space is taken some spreads wider on either side.
    wide = 0.0 if preset or not hasattr(w, "sigma") else 6 * w.sigma
    return {"space": (-wide, float(w.side) + wide, 0.0), "top_speed": 10.0 * preset.speed_step if preset else 200.0, "lifetime": preset.lifetime_dual if preset else 2}


def _moving_cost(log: _Log, w, name: str, at: float, ticks: int, q_rate: float, u_rate: float, **opts) -> None:
    """Build, query and update seconds of a moving method over some ticks of a workload."""
    open_, apply, join = MOVING[name]
    opts = _options(name, w) | opts
    slim = lambda d: d.select("id", "x", "y", "vx", "vy")
    began, objects = mark(), w.objects
    state = log.time(name, at, lambda: open_(slim(objects), 0, **opts), "build")
    for t in range(ticks):
        q = w.queries(objects, q_rate, t)
        log.time(name, at, lambda s=state, q=q, t=t: discard(join(s, q, t)), "query")
        objects, ups = w.step(objects, t, u_rate)
        state = log.time(name, at, lambda s=state, ups=ups, t=t: apply(s, ups, t + 1), "update")
        release(log.spark, began, mark(), [objects, *(v for v in vars(state).values() if isinstance(v, DataFrame))])


def _static_cost(log: _Log, w, name: str, join: Join, at: float, ticks: int, q_rate: float, u_rate: float) -> None:
    """The same of a static method: trees build apart from the query, other methods within it; updates rewrite the base."""
    objects = w.objects
    for t in range(ticks):
        points, q = objects.select("id", "x", "y"), staged(w.queries(objects, q_rate, t), "queries")
        if name == "packed_tree":
            tree = log.time(name, at, lambda p=points: trees.point_tree(p), "build")
            log.time(name, at, lambda k=tree, q=q: discard(trees.probe(k, q)), "query")
        else:
            log.time(name, at, lambda p=points, q=q: discard(join(p, q)), "build and query")
        before = objects.select("id", "x", "y", "vx", "vy")
        objects, ups = w.step(objects, t, u_rate)
        log.time(name, at, lambda o=before, u=ups: (staged(updates.for_static(u), "rewritten"), staged(updates.applied(o, u), "base")), "update")


def _generated(s: all_events.Events) -> all_events.Events:
    """The spans from the state's tick on are made; nothing stores them, so each read makes its own."""
    discard(all_events.spans(s, s.tick))
    return s


def _events_cost(log: _Log, u: uniform.Uniform, at: float, ticks: int, q_rate: float, u_rate: float, cycle: int = 20) -> None:
    """The event method: queriers fixed, all events of a cycle made at once, changed objects joined afresh."""
    state = log.time("all_events", at, lambda: _generated(all_events.open_events(u.objects, chosen("q0", q_rate), u.window, 0, cycle=cycle)), "build")
    log.rows[-1][6]["queued"] = float(all_events.events(state).count())
    objects = u.objects
    for t in range(ticks):
        log.time("all_events", at, lambda s=state: discard(all_events.result(s)), "query")
        objects, ups = u.step(objects, t, u_rate)
        state = log.time("all_events", at, lambda s=state, ups=ups: _generated(all_events.step_events(s, ups.where("kind = 'velocity'"), ups.where("kind = 'position'"))), "update")


def _lifetimes(name: str, method: str, lives: tuple[int, ...], spark, sf, preset: str, ticks: int, rate: float) -> DataFrame:
    log, (u, _) = _Log(spark, name), _uniform(spark, sf, preset=preset)
    for life in lives:
        _moving_cost(log, u, method, life, max(ticks, life + 2), rate, rate, lifetime=life)
    return log.frame()


def e8(spark, sf, ticks: int = 8) -> DataFrame:
    """Lifetime of the moving tree; each runs beyond its lifetime, so that it expires."""
    return _lifetimes("e8", "moving_tree", (2, 5, 20, 60), spark, sf, "uniform", ticks, 0.5)


def e9(spark, sf, ticks: int = 8) -> DataFrame:
    """Lifetime of the dual tree's epochs; each runs beyond two of them."""
    return _lifetimes("e9", "dual_tree", (1, 2, 5, 50), spark, sf, "uniform", ticks, 0.5)


def e10(spark, sf, ticks: int = 4) -> DataFrame:
    """Cycle of the event method at 0.01 % queriers and 0.1 % updaters: queue, build, query, update."""
    log, (u, _) = _Log(spark, "e10"), _uniform(spark, sf, preset="large")
    for cycle in (2, 7, 12, 17, 22):
        _events_cost(log, u, cycle, ticks, 1e-4, 1e-3, cycle)
    return log.frame()


def e11(spark, sf) -> DataFrame:
    """Query rate: seconds and work of static methods, and the moving and the event methods."""
    log, (u, _) = _Log(spark, "e11"), _uniform(spark, sf)
    for rate in (0.1, 0.3, 0.5, 0.7, 0.9):
        q = u.queries(u.objects, rate)
        for name, join in static_methods(u).items():
            log.time(name, rate, lambda j=join, q=q: discard(j(u.objects, q)))
        for name in KERNEL_NAMES:
            log.count(name, rate, partition.kernel_counters(name, u.objects, q))
        for name in MOVING:
            _moving_cost(log, u, name, rate, 2, rate, 0.5)
        _events_cost(log, u, rate, 2, rate, 0.5)
    return log.frame()


def e12(spark, sf, ticks: int = 2) -> DataFrame:
    """Build, query, update of all methods at 50 % and 50 %."""
    log, (u, _) = _Log(spark, "e12"), _uniform(spark, sf)
    for name, join in static_methods(u).items():
        _static_cost(log, u, name, join, u.n, ticks, 0.5, 0.5)
    for name in MOVING:
        _moving_cost(log, u, name, u.n, ticks, 0.5, 0.5)
    return log.frame()


def e13(spark, sf, ticks: int = 2) -> DataFrame:
    """Update rate, moving methods."""
    log, (u, _) = _Log(spark, "e13"), _uniform(spark, sf)
    for rate in (0.1, 0.3, 0.5, 0.7, 0.9):
        for name in MOVING:
            _moving_cost(log, u, name, rate, ticks, 0.5, rate)
    return log.frame()


def _tiny(log: _Log, u: uniform.Uniform, q_rate: float, u_rate: float, ticks: int) -> None:
    at = f"{q_rate:g}/{u_rate:g}"
    for name in ("packed_tree", "twin_tree"):
        _static_cost(log, u, name, static_methods(u)[name], at, ticks, q_rate, u_rate)
    for name in MOVING:
        _moving_cost(log, u, name, at, ticks, q_rate, u_rate)
    _events_cost(log, u, at, ticks, q_rate, u_rate)


def e14(spark, sf, ticks: int = 2) -> DataFrame:
    """Very low rates on the large workload: build, query and update of five methods."""
    log, (u, _) = _Log(spark, "e14"), _uniform(spark, sf, preset="large")
    for q_rate, u_rate in ((1e-4, 1e-4), (1e-4, 1e-2), (1e-2, 1e-4)):
        _tiny(log, u, q_rate, u_rate, ticks)
    return log.frame()


def e15(spark, sf, ticks: int = 2) -> DataFrame:
    """Profile of the five methods at the lowest rates: Spark's figures summed over all phases and ticks."""
    log, (u, _) = _Log(spark, "e15"), _uniform(spark, sf, preset="large")
    _tiny(log, u, 1e-4, 1e-4, ticks)
    rows = log.frame().select("run", "method", "workload", "seconds", F.explode("metrics").alias("k", "v"))
    total = rows.groupBy("run", "method", "workload", "k").agg(F.sum("v").alias("v")).groupBy("run", "method", "workload").agg(F.map_from_entries(F.collect_list(F.struct("k", "v"))).alias("metrics"))
    seconds = log.frame().groupBy("method").agg(F.sum("seconds").alias("seconds"))
    return total.join(seconds, "method").select("run", "method", "workload", F.lit(0).alias("tick"), F.lit("profile").alias("phase"), "seconds", "metrics")


def e16(spark, sf) -> DataFrame:
    """Skew: hotspots from one to many, static and moving methods."""
    log = _Log(spark, "e16")
    for h in (1, 10, 100, 1000):
        g = gaussian.build(spark, sf, h)
        points, q = g.objects.select("id", "x", "y"), g.queries(g.objects)
        for name in KERNEL_NAMES:
            log.count(name, h, partition.kernel_counters(name, points, q, leaves=32))
        for name, join in {"uniform_grid": lambda p, q: keyed.uniform_grid(p, q, salt=4), "twin_tree": trees.twin_tree}.items():
            log.time(name, h, lambda j=join, p=points, q=q: discard(j(p, q)))
        for name in MOVING:
            _moving_cost(log, g, name, h, 2, 0.5, 0.5)
    return log.frame()


def e17(spark, sf) -> DataFrame:
    """Road networks, static and moving methods."""
    log = _Log(spark, "e17")
    for shape in network.SHAPES:
        n = network.build(spark, sf, shape)
        points, q = n.objects.select("id", "x", "y"), n.queries()
        for name, join in {"packed_tree": trees.packed_tree, "uniform_grid": keyed.uniform_grid, "twin_tree": trees.twin_tree}.items():
            log.time(name, shape, lambda j=join, p=points, q=q: discard(j(p, q)))
        log.time("network", shape, lambda n=n: network.step(n, 1), "step")
        for name in MOVING:
            _moving_cost(log, n, name, shape, 2, 0.5, 0.5)
    return log.frame()


def e18(spark, sf) -> DataFrame:
    """Number of points at constant density."""
    log = _Log(spark, "e18")
    for n in range(10_000, 100_000, 20_000):
        u, q = _uniform(spark, sf, n)
        for name in KERNEL_NAMES:
            log.count(name, n, partition.kernel_counters(name, u.objects, q))
        for name, join in static_methods(u).items():
            log.time(name, n, lambda j=join, u=u, q=q: discard(j(u.objects, q)))
        for name in MOVING:
            _moving_cost(log, u, name, n, 2, 0.5, 0.5)
    return log.frame()


def e19(spark, sf) -> DataFrame:
    log = _Log(spark, "e19")
    f, side = fish.build(spark, sf)
    for name, join in {"uniform_grid": keyed.uniform_grid, "packed_tree": trees.packed_tree, "twin_tree": trees.twin_tree}.items():
        log.time(name, side, lambda j=join: discard(fish.step(f, side, join=j)))
    return log.frame()


def e20(spark, sf) -> DataFrame:
    """Lookahead at four pairs of rates: static methods on a moved copy, moving ones by their bounds after one tick of updates."""
    log, (u, _) = _Log(spark, "e20"), _uniform(spark, sf, preset="large")
    for u_rate in (1e-4, 1e-2):
        objects, ups = u.step(u.objects, 1, u_rate)
        states = {}
        for name, (open_, apply, _) in MOVING.items():
            state = open_(u.objects, 1, **_options(name, u))
            states[name] = log.time(name, f"-/{u_rate:g}", lambda s=state, a=apply: a(s, ups, 2), "update")
        for q_rate in (1e-4, 1e-2):
            for k in (0, 50, 100, 200):
                at, asking = f"{k}:{q_rate:g}/{u_rate:g}", u.queriers(objects, q_rate)
                q = u.window.over(predict.shifted(asking, k))
                for name, join in {"packed_tree": trees.packed_tree, "twin_tree": trees.twin_tree}.items():
                    log.time(name, at, lambda j=join, k=k, a=asking: discard(predict.static(j, objects, a, u.window, k)))
                for name, (_, _, join) in MOVING.items():
                    log.time(name, at, lambda j=join, k=k, q=q, s=states[name]: discard(j(s, q, 2 + k)))
    return log.frame()


def e21(spark, sf) -> DataFrame:
    """Leaves of the space partition: replication, balance, time and its phases, on this session's cores (bench.py cores runs it on 1, 2, ...)."""
    log, (u, _) = _Log(spark, "e21"), _uniform(spark, sf, preset="large")
    q = staged(u.queries(u.objects, 1e-2), "queries")
    cores = spark.sparkContext.defaultParallelism
    for workers in sorted({1, 2, 4, 8, 12, cores}):
        split = log.time("partition", workers, lambda w=workers: partition.fit(u.objects, 4 * w), "fit")
        h = staged(partition.halo(u.objects.select("id", "x", "y"), split, q), "halo")
        log.time("partition", workers, lambda s=split: discard(partition.halo(u.objects.select("id", "x", "y"), s, q)), "deal")
        top, mean = h.groupBy("leaf").agg(F.count(F.lit(1)).alias("n")).agg(F.max("n"), F.avg("n")).first()
        copies = mean * 4 * workers / u.n - 1
        for name in ("packed_tree", "twin_tree"):
            log.time(name, workers, lambda m=name, s=split: discard(partition.kernel_join(m, u.objects, q, split=s)), replication=copies, balance=top / mean, cores=cores)
    return log.frame()


def speed_up(spark, sf) -> dict[str, float]:
    """Seconds of the two parallel trees on this session's cores, after one run that compiles."""
    u, out, cores = uniform.build(spark, sf, "large"), {}, spark.sparkContext.defaultParallelism
    q = staged(u.queries(u.objects, 1e-2), "queries")
    for name in ("packed_tree", "twin_tree"):
        for _ in range(2):
            began = time.perf_counter()
            discard(partition.parallel(name, u.objects, q, cores))
            out[name] = round(time.perf_counter() - began, 3)
    return out


def _strips_and_lists(spark, sf) -> DataFrame:
    """e5: the three sweep structures, and strips of the striped one."""
    log, (u, q) = _Log(spark, "e5"), _uniform(spark, sf)
    for name, options in {"sweep_list": [None], "sweep_forward": [None], "sweep_striped": [1, 8, 32, 128, 512, 1024]}.items():
        for v in options:
            more = {} if v is None else {"strips": v}
            log.time(name, v or 0, lambda n=name, m=more: discard(partition.kernel_join(n, u.objects, q, **m)))
            log.count(name, v or 0, partition.kernel_counters(name, u.objects, q, **more))
    return log.frame()


def e6(spark, sf) -> DataFrame:
    """Partitions of the tile merge, tiles for each partition, on uniform and on skewed points."""
    log, (u, q) = _Log(spark, "e6"), _uniform(spark, sf)
    g = gaussian.build(spark, sf, 10)
    for name, points, queries, side in (("uniform", u.objects, q, u.side), ("hotspots", g.objects.select("id", "x", "y"), g.queries(g.objects), g.side)):
        for per_tile in (5, 25, 100, 400):
            log.count(f"tile_merge {name}", per_tile, partition.kernel_counters("tile_merge", points, queries, per_tile=per_tile))
        for tiles in (8, 24, 48):
            for parts in (8, 32):
                log.time(f"tile_merge {name}", f"{tiles}x{tiles} tiles", lambda p=points, k=queries, t=tiles, n=parts, s=side: discard(keyed.tile_merge(p, k, tile=s / t, tiles_per_row=t, parts=n)), f"{parts} partitions")
    return log.frame()


EXPERIMENTS: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "e1": e1, "e2": e2, "e3": _sweep("e3", "uniform_grid", (4, 25, 100, 296, 1000, 4000), "per_cell"), "e4": e4,
    "e5": _strips_and_lists, "e6": e6, "e7": e7,
    "e8": e8, "e9": e9, "e10": e10, "e11": e11, "e12": e12, "e13": e13, "e14": e14, "e15": e15, "e16": e16, "e17": e17, "e18": e18, "e19": e19, "e20": e20, "e21": e21,
}
