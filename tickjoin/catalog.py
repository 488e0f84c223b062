"""Registered queries of the spatial engine and their SQL twins."""

from __future__ import annotations

import uuid
from collections.abc import Callable
from functools import partial

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import metrics, sinks
from .functions import sqlside
from .functions.draw import chosen, chosen_sql, h, sql
from .model import Rect, inside
from .operators import all_events, fetch, keyed, moving, predict, trees
from .plans import partition, planner, updates
from .session import mark, release, shared_root, staged
from .sources import testdata, trace
from .streaming import ticks
from .workloads import fish, gaussian, network, uniform

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}
TICKS, AHEAD = 5, 10

_memo: dict = {}


def _once(spark: SparkSession, sf_dir: str, name: str, make: Callable):
    """What several queries share, made once per application and folder."""
    key = spark.sparkContext.applicationId, sf_dir, name
    if key not in _memo:
        _memo[key] = make()
    return _memo[key]


def register(name: str, oracle: str | None = None):
    def put(f):
        QUERIES[name] = f
        if oracle:
            ORACLES[name] = oracle
        return f

    return put


# Shared inputs -----------------------------------------------------------------------------------


def uni(spark, sf) -> uniform.Uniform:
    return _once(spark, sf, "uniform", lambda: uniform.build(spark, sf))


def uni_queries(spark, sf) -> DataFrame:
    return _once(spark, sf, "queries", lambda: staged(uni(spark, sf).queries(uni(spark, sf).objects), "queries"))


def uni_trace(spark, sf) -> tuple[list[DataFrame], list[DataFrame]]:
    """Objects of ticks 0..TICKS and the updates between."""

    def make():
        u = uni(spark, sf)
        objects, ups = [u.objects], []
        for t in range(TICKS):
            o, up = u.step(objects[-1], t)
            objects.append(o)
            ups.append(up)
        return objects, ups

    return _once(spark, sf, "trace", make)


def _events_states(spark, sf) -> list:
    def make():
        u, (_, ups) = uni(spark, sf), uni_trace(spark, sf)
        began = mark()
        states = [all_events.open_events(u.objects, chosen("q0", 0.5), u.window, 0, cycle=20)]
        for up in ups:
            states = [all_events.step_events(states[-1], up.where("kind = 'velocity'"), up.where("kind = 'position'"))]
            release(spark, began, mark(), [f for s in states for f in s.frames()])
        return states

    return _once(spark, sf, "events", make)


# SQL of the uniform workload -----------------------------------------------------------------------


def _draw_sql(t: int) -> tuple[str, str]:
    speed, angle = f"20 * (1 + {sql(f'v{t}s')} % 10)", f"radians(({sql(f'v{t}d')} % 360)::DOUBLE)"
    return f"round({speed} * cos({angle}))", f"round({speed} * sin({angle}))"


UNI = f"""
space AS (SELECT floor(100 * sqrt(count(*)))::BIGINT AS side FROM orders),
p0 AS (SELECT id, ({sql('x')} % side)::DOUBLE AS x, ({sql('y')} % side)::DOUBLE AS y, {_draw_sql(0)[0]} AS vx, {_draw_sql(0)[1]} AS vy FROM (SELECT o_orderkey AS id FROM orders), space)
"""


def _ticks_sql(n: int) -> str:
    """CTEs p0 .. pn: objects at each tick with the velocity that brought them there."""
    out = UNI
    for t in range(n):
        vx, vy = _draw_sql(t)
        new = f"CASE WHEN {chosen_sql(f'u{t}', 0.5)} THEN {{}} ELSE {{}} END" if t else "{1}"
        out += f""", n{t} AS (SELECT id, x, y, {new.format(vx, 'vx')} AS vx, {new.format(vy, 'vy')} AS vy FROM p{t}),
p{t + 1} AS (SELECT id, (((x + vx) % side) + side) % side AS x, (((y + vy) % side) + side) % side AS y, vx, vy FROM n{t}, space)"""
    return out


def _pairs_sql(points: str, where: str, half: float = 200) -> str:
    return f"SELECT q.id AS qid, p.id AS pid FROM (SELECT * FROM {points} WHERE {where}) q JOIN {points} p ON p.x BETWEEN q.x - {half} AND q.x + {half} AND p.y BETWEEN q.y - {half} AND q.y + {half}"


PAIRS0 = f"WITH {UNI} {_pairs_sql('p0', chosen_sql('q0', 0.5))}"
PAIRS5 = f"WITH {_ticks_sql(TICKS)} {_pairs_sql(f'p{TICKS}', chosen_sql(f'q{TICKS}', 0.5))}"
FIXED5 = f"WITH {_ticks_sql(TICKS)} {_pairs_sql(f'p{TICKS}', chosen_sql('q0', 0.5))}"
AHEAD0 = f"WITH {UNI}, s AS (SELECT id, x + {AHEAD} * vx AS x, y + {AHEAD} * vy AS y FROM p0) {_pairs_sql('s', chosen_sql('q0', 0.5))}"


# Static methods ---------------------------------------------------------------------------------


def _static(name: str, join: Callable[[uniform.Uniform, DataFrame, DataFrame], DataFrame]) -> None:
    register(name, PAIRS0)(lambda spark, sf: join(uni(spark, sf), uni(spark, sf).objects, uni_queries(spark, sf)))


_static("join_brute", lambda u, p, q: keyed.brute(p, q))
_static("join_uniform_grid", lambda u, p, q: keyed.uniform_grid(p, q, density=u.n / u.side**2))
_static("join_grid_13", lambda u, p, q: keyed.uniform_grid(p, q, cell_side=u.side / 13))
_static("join_grid_salted", lambda u, p, q: keyed.uniform_grid(p, q, salt=4))
_static("join_sorted_scan", lambda u, p, q: keyed.sorted_scan(p, q))
_static("join_zcurve", lambda u, p, q: keyed.zcurve(p, q, space=(0, 0, u.side)))
_static("join_zcurve_capped", lambda u, p, q: keyed.zcurve(p, q, space=(0, 0, u.side), split="capped"))
_static("join_zcurve_single", lambda u, p, q: keyed.zcurve(p, q, space=(0, 0, u.side), split="single"))
_static("join_packed_tree", lambda u, p, q: trees.packed_tree(p, q))
_static("join_quantised_tree", lambda u, p, q: trees.quantised_tree(p, q))
for _b in (1, 2, 4):
    _static(f"join_quantised_{_b}b", lambda u, p, q, b=_b: trees.quantised_tree(p, q, qbytes=b))
for _j in ("nested", "clip", "sweep"):
    _static(f"join_twin_tree_{_j}", lambda u, p, q, j=_j: trees.twin_tree(p, q, node_join=j))
    _static(f"kernel_twin_tree_{_j}", lambda u, p, q, j=_j: partition.kernel_join("twin_tree", p, q, node_join=j))
_static("join_tile_merge", lambda u, p, q: keyed.tile_merge(p, q, tile=keyed.tile_sides(u.n, u.side), tiles_per_row=round((u.n / 25) ** 0.5)))
_static("join_tile_merge_tiled", lambda u, p, q: keyed.tile_merge(p, q, tile=u.side / 24, tiles_per_row=24, parts=8))
_static("join_striped", lambda u, p, q: keyed.striped(p, q))
_static("join_sweep_list", lambda u, p, q: partition.kernel_join("sweep_list", p, q))
_static("join_sweep_striped", lambda u, p, q: partition.kernel_join("sweep_striped", p, q, strips=128))
_static("join_sweep_forward", lambda u, p, q: partition.kernel_join("sweep_forward", p, q))
for _k, _o in (("sorted_scan", {}), ("uniform_grid", {}), ("zcurve", {}), ("packed_tree", {}), ("quantised_tree", {}), ("tile_merge", {})):
    _static(f"kernel_{_k}", lambda u, p, q, k=_k, o=_o: partition.kernel_join(k, p, q, **o))
_static("kernel_zcurve_capped", lambda u, p, q: partition.kernel_join("zcurve", p, q, max_parts=8))
_static("kernel_zcurve_single", lambda u, p, q: partition.kernel_join("zcurve", p, q, max_parts=1))
_static("parallel_packed_tree", lambda u, p, q: partition.parallel("packed_tree", p, q, 4))
_static("parallel_twin_tree", lambda u, p, q: partition.parallel("twin_tree", p, q, 4))
_static("range_rewrite", lambda u, p, q: planner.rewrite(p, q))


@register("sql_tick_join", PAIRS0)
def _sql_join(spark, sf):
    sqlside.register(spark, uni(spark, sf).objects, uni_queries(spark, sf))
    return sqlside.tick_join(spark, 400)


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    u = uniform.build(spark, sf_dir)
    return trees.twin_tree(u.objects, u.queries(u.objects))


# Moving methods -----------------------------------------------------------------------------------

_MOVING = {
    "moving_tree": (moving.open_tree, moving.apply_tree, moving.join_tree, lambda u: {}),
    "moving_tree_loose": (moving.open_tree, moving.apply_tree, moving.join_tree, lambda u: {"tighten": False, "split": "plain", "lifetime": 3}),
    "dual_tree": (moving.open_dual, moving.apply_dual, moving.join_dual, lambda u: {"space": (0.0, u.side, 0.0), "top_speed": 10.0 * u.preset.speed_step, "lifetime": u.preset.lifetime_dual}),
}


def _moved(kind: str, spark, sf) -> DataFrame:
    u, (objects, ups) = uni(spark, sf), uni_trace(spark, sf)
    open_, apply, join, opts = _MOVING[kind]
    began = mark()
    state = open_(objects[0], 0, **opts(u))
    for t, up in enumerate(ups):
        state = apply(state, up, t + 1)
        release(spark, began, mark(), state.frames())
    return join(state, u.queries(objects[-1], 0.5, TICKS), TICKS)


def _ahead(kind: str, spark, sf) -> DataFrame:
    u = uni(spark, sf)
    open_, _, join, opts = _MOVING[kind]
    asking = u.window.over(predict.shifted(u.queriers(u.objects), AHEAD))
    return join(open_(u.objects, 0, **opts(u)), asking, AHEAD)


for _m in _MOVING:
    register(f"join_{_m}", PAIRS5)(partial(_moved, _m))
for _m in ("moving_tree", "dual_tree"):
    register(f"predict_{_m}_k10", AHEAD0)(partial(_ahead, _m))
for _n, _f in (("grid", keyed.uniform_grid), ("packed_tree", trees.packed_tree), ("twin_tree", trees.twin_tree)):
    register(f"predict_static_{_n}_k10", AHEAD0)(lambda spark, sf, f=_f: predict.static(f, uni(spark, sf).objects, uni(spark, sf).queriers(uni(spark, sf).objects), uni(spark, sf).window, AHEAD))
register("join_all_events", FIXED5)(lambda spark, sf: all_events.result(_events_states(spark, sf)[-1]))
_FIX = chosen_sql("q0", 0.5)
register("event_deltas", f"""
WITH {_ticks_sql(TICKS)}, a AS ({_pairs_sql(f'p{TICKS - 1}', _FIX)}), b AS ({_pairs_sql(f'p{TICKS}', _FIX)})
SELECT qid, pid, 1::INTEGER AS sign FROM (SELECT * FROM b EXCEPT SELECT * FROM a) UNION ALL SELECT qid, pid, -1::INTEGER FROM (SELECT * FROM a EXCEPT SELECT * FROM b)
""")(lambda spark, sf: all_events.deltas(_events_states(spark, sf)[-1], TICKS))


@register("continuous_result", FIXED5)
def _continuous(spark, sf):
    return all_events.continued(_events_states(spark, sf)[-1], TICKS)


@register("event_queue")
def _queue(spark, sf):
    return all_events.queued(_events_states(spark, sf)[-1])


# Updates, traces ----------------------------------------------------------------------------------

register("advance_torus", f"WITH {_ticks_sql(TICKS)} SELECT id, x, y FROM p{TICKS}")(lambda spark, sf: uni_trace(spark, sf)[0][-1].select("id", "x", "y"))

_UPD = """
u AS (
  SELECT event_id AS seq, CASE event_type WHEN 'signup' THEN 'insert' WHEN 'error' THEN 'delete' WHEN 'click' THEN 'velocity' ELSE 'position' END AS kind,
    floor((epoch(ts) - 1704067200) / 3600)::BIGINT AS tick, user_id AS id FROM events
)
"""


def _event_updates(spark, sf) -> DataFrame:
    e = testdata.table(spark, sf, "events")
    kind = F.when(F.col("event_type") == "signup", "insert").when(F.col("event_type") == "error", "delete").when(F.col("event_type") == "click", "velocity").otherwise("position")
    at = F.floor((F.unix_seconds(F.col("ts").cast("timestamp")) - 1704067200) / 3600).cast("int")
    pay = [(h(c, "event_id") % 1000).cast("double").alias(c) for c in ("x", "y", "vx", "vy")]
    return e.select(at.alias("tick"), F.col("event_id").alias("seq"), kind.alias("kind"), F.col("user_id").alias("id"), *pay)


register("update_static_rewrite", f"WITH {_UPD}, k AS (SELECT tick, unnest(CASE WHEN kind IN ('velocity', 'position') THEN ['delete', 'insert'] ELSE [kind] END) AS kind FROM u) SELECT tick::INTEGER AS tick, kind, count(*) AS n FROM k GROUP BY ALL")(
    lambda spark, sf: updates.for_static(_event_updates(spark, sf)).groupBy("tick", "kind").agg(F.count(F.lit(1)).alias("n")))


@register("update_apply", f"""
WITH {_UPD}, r AS (SELECT *, row_number() OVER (PARTITION BY id ORDER BY tick DESC, seq DESC) AS k FROM u),
l AS (SELECT * FROM r WHERE k = 1)
SELECT id, ({sql('x', 'seq')} % 1000)::DOUBLE AS x FROM l WHERE kind <> 'delete' AND (kind = 'insert' OR id % 2 = 0)
UNION ALL SELECT DISTINCT id, 0::DOUBLE FROM u WHERE id % 2 = 0 AND id NOT IN (SELECT id FROM l)
""")
def _applied(spark, sf):
    """Updates of all ticks at once on the even users as base data."""
    u = _event_updates(spark, sf)
    base = u.select("id").distinct().where("id % 2 = 0").select("id", *[F.lit(0.0).alias(c) for c in ("x", "y", "vx", "vy")])
    return updates.applied(base, u).select("id", "x")


register("update_unknown", f"WITH {_UPD} SELECT kind, count(*) AS n FROM u WHERE kind <> 'insert' AND id % 2 <> 0 GROUP BY kind")(
    lambda spark, sf: updates.unknown(_event_updates(spark, sf).select("id").distinct().where("id % 2 = 0"), _event_updates(spark, sf)))


@register("trace_roundtrip", f"WITH {UNI} SELECT id, {_draw_sql(2)[0]} AS vx, {_draw_sql(2)[1]} AS vy FROM p0 WHERE {chosen_sql('u2', 0.5)}")
def _roundtrip(spark, sf):
    u, (objects, ups) = uni(spark, sf), uni_trace(spark, sf)

    def make():
        path = f"{shared_root(spark)}/trace-{uuid.uuid4().hex}"
        trace.write(path, u.objects, [u.queries(o, 0.5, t) for t, o in enumerate(objects[:3])], ups[:3])
        return path

    t = trace.Trace(spark, _once(spark, sf, "trace_path", make))
    return t.updates(2).where("kind = 'velocity'").select("id", "vx", "vy")


# Workloads ----------------------------------------------------------------------------------------

_PER = "SELECT qid, count(*) AS n FROM (%s) GROUP BY qid"


def _gauss_sql(h: int) -> str:
    spot = lambda s: f"({sql(s, 'hot')} % side)::DOUBLE"
    return f"""WITH space AS (SELECT floor(100 * sqrt(count(*)))::BIGINT AS side FROM orders),
a AS (SELECT o_orderkey AS id, {sql('h', 'o_orderkey')} % {h} AS hot, (side * 0.05::DOUBLE) * sqrt(-2.0::DOUBLE * ln((1 + {sql('g1', 'o_orderkey')}) / 4294967297.0::DOUBLE)) AS r, (2 * pi()) * {sql('g2', 'o_orderkey')} / 4294967296.0::DOUBLE AS t, side FROM orders, space),
g AS (SELECT id, {spot('hx')} + round(r * cos(t)) AS x, {spot('hy')} + round(r * sin(t)) AS y FROM a)
""" + _PER % _pairs_sql("g", chosen_sql("q0", 0.5))


for _h in (1, 10, 100):
    register(f"gaussian_h{_h}", _gauss_sql(_h))(lambda spark, sf, h=_h: (lambda g: metrics.neighbours(keyed.uniform_grid(g.all, g.queries(), cell_side=400)))(gaussian.build(spark, sf, h)))
_RINGS = f"""rg AS (SELECT o_orderkey AS id, u, (u >= 1)::INTEGER + (u >= 2)::INTEGER AS ring FROM (SELECT o_orderkey, sqrt(-2.0::DOUBLE * ln((1 + {sql('g1', 'o_orderkey')}) / 4294967297.0::DOUBLE)) AS u FROM orders)),
rs AS (SELECT id, ring, [200, 100, 50][ring + 1]::INTEGER AS speed, [2, 4, 8][ring + 1]::INTEGER AS period, {sql('ph')} % [2, 4, 8][ring + 1] AS phase, {sql('in')} % 20 AS inserted FROM rg)"""
register("gaussian_rings", f"WITH {_RINGS} SELECT ring, period, speed, count(*) AS n FROM rs WHERE inserted <= 24 AND (24 + phase) % period = 0 GROUP BY ALL")(lambda spark, sf: gaussian.build(spark, sf, 10).updaters(24).groupBy("ring", "period", "speed").agg(F.count(F.lit(1)).alias("n")))


def _gauss_ticks(hot: int, n: int) -> str:
    """CTEs: the Gaussian objects at tick n with rings, insertions and regular turns."""
    base = _gauss_sql(hot).split("SELECT qid, count(*)")[0].rstrip().removeprefix("WITH ")
    vel = lambda t: [f"round(speed * (1 + {sql(f'v{t}s')} % 10) / 10 * {f}(radians(({sql(f'v{t}d')} % 360)::DOUBLE)))" for f in ("cos", "sin")]
    out = f"{base}, {_RINGS}, all0 AS (SELECT g.id, x, y, {vel(0)[0]} AS vx, {vel(0)[1]} AS vy, speed, period, phase, inserted FROM g JOIN rs USING (id))"
    for t in range(n):
        turn = f"inserted <= {t} AND ({t} + phase) % period = 0" if t else "false"
        out += f""", turn{t} AS (SELECT id, x, y, CASE WHEN {turn} THEN {vel(t)[0]} ELSE vx END AS vx, CASE WHEN {turn} THEN {vel(t)[1]} ELSE vy END AS vy, speed, period, phase, inserted FROM all{t}),
all{t + 1} AS (SELECT id, CASE WHEN inserted <= {t} THEN x + vx ELSE x END AS x, CASE WHEN inserted <= {t} THEN y + vy ELSE y END AS y, vx, vy, speed, period, phase, inserted FROM turn{t})"""
    return f"WITH {out}, here AS (SELECT * FROM all{n} WHERE inserted <= {n}) "


def _driven(w, kind: str, ticks: int, **opts) -> DataFrame:
    """Result sizes of a moving method at the last of some ticks of a workload."""
    open_, apply, join, _ = _MOVING[kind]
    objects, began = w.objects, mark()
    state = open_(objects.select("id", "x", "y", "vx", "vy"), 0, **opts)
    for t in range(ticks):
        objects, ups = w.step(objects, t)
        state = apply(state, ups, t + 1)
        release(objects.sparkSession, began, mark(), [objects, *state.frames()])
    return metrics.neighbours(join(state, w.queries(objects, 0.5, ticks), ticks))


_GAUSS5 = _gauss_ticks(10, 5) + _PER % _pairs_sql("here", chosen_sql("q5", 0.5))
register("gaussian_tick5_moving_tree", _GAUSS5)(lambda spark, sf: _driven(gaussian.build(spark, sf, 10), "moving_tree", 5))


@register("gaussian_tick5_static", _GAUSS5)
def _gauss5(spark, sf):
    g = gaussian.build(spark, sf, 10)
    objects = g.objects
    for t in range(5):
        objects, _ = g.step(objects, t)
    return metrics.neighbours(keyed.uniform_grid(objects.select("id", "x", "y"), g.queries(objects, 0.5, 5), cell_side=400, salt=4))


def _large_sql(preset: str, rate: float) -> str:
    p = uniform.PRESETS[preset]
    ids = "SELECT ((l_orderkey * 8 + l_linenumber) * 100000 + l_partkey) * 10000 + l_suppkey AS id FROM lineitem"
    return f"""SELECT count(*) AS n, sum(qid % 1000003 * 31 + pid % 1000003)::BIGINT AS checksum FROM (WITH space AS (SELECT floor({p.side_factor} * sqrt(count(*)))::BIGINT AS side FROM lineitem),
g AS (SELECT id, ({sql('x')} % side)::DOUBLE AS x, ({sql('y')} % side)::DOUBLE AS y FROM ({ids}), space) {_pairs_sql('g', chosen_sql('q0', rate), p.box / 2)})"""


def _large(preset: str, rate: float, spark, sf) -> DataFrame:
    u = uniform.build(spark, sf, preset)
    pairs = keyed.uniform_grid(u.objects.select("id", "x", "y"), u.queries(u.objects, rate), density=u.n / u.side**2)
    return pairs.agg(F.count(F.lit(1)).alias("n"), F.sum(F.col("qid") % 1000003 * 31 + F.col("pid") % 1000003).alias("checksum"))


for _p, _r in (("medium", 0.05), ("large", 0.01)):
    register(f"uniform_{_p}", _large_sql(_p, _r))(partial(_large, _p, _r))
register("gaussian_salted_h1", _gauss_sql(1))(lambda spark, sf: (lambda g: metrics.neighbours(keyed.uniform_grid(g.all, g.queries(), cell_side=400, salt=8)))(gaussian.build(spark, sf, 1)))
register("embeddings_hotspots", f"""WITH e AS (SELECT vec_id AS id, round(({sql('hx', 'label')} % 10000)::DOUBLE + embedding[1]::DOUBLE * 4000) AS x, round(({sql('hy', 'label')} % 10000)::DOUBLE + embedding[2]::DOUBLE * 4000) AS y FROM embeddings) {_pairs_sql('e', 'true')}""")(
    lambda spark, sf: (lambda e: keyed.uniform_grid(e, Rect(200, 200).over(e)))(staged(gaussian.embedding_hotspots(spark, sf), "hotspots")))


def _net_sql(rho: int) -> str:
    return f"""WITH k AS (SELECT floor(316 * sqrt((SELECT count(*) FROM orders)))::BIGINT AS side, ceil(sqrt((SELECT count(*) FROM customer)))::BIGINT AS w, (SELECT count(*) FROM customer) AS n),
c AS (SELECT *, side // w AS cell FROM k),
nd AS (SELECT c_custkey AS node, ((c_custkey % w) * cell + cell // 4 + {sql('nx', 'c_custkey')} % (cell // 2))::DOUBLE AS x, ((c_custkey // w) * cell + cell // 4 + {sql('ny', 'c_custkey')} % (cell // 2))::DOUBLE AS y FROM customer, c),
ed AS (SELECT row_number() OVER (ORDER BY src, dst) - 1 AS edge, src, dst FROM (
  SELECT node AS src, node + 1 AS dst FROM nd, c WHERE node % w < w - 1 AND node + 1 < n
  UNION ALL SELECT node, node + w FROM nd, c WHERE node + w < n AND (node % w = 0 OR {sql('ne', 'node')} % 1000 < {rho}))),
o AS (SELECT o_orderkey AS id, {sql('oe', 'o_orderkey')} % (SELECT count(*) FROM ed) AS edge, ({sql('of', 'o_orderkey')} % 1000) / 1000.0::DOUBLE AS f FROM orders),
g AS (SELECT id, round(a.x + (b.x - a.x) * f) AS x, round(a.y + (b.y - a.y) * f) AS y FROM o JOIN ed USING (edge) JOIN nd a ON a.node = src JOIN nd b ON b.node = dst)
""" + _pairs_sql("g", chosen_sql("q0", 0.5), 632)


for _s, _rho in network.SHAPES.items():
    register(f"network_{_s}", _net_sql(_rho))(lambda spark, sf, s=_s: (lambda n: keyed.uniform_grid(n.objects, n.queries()))(network.build(spark, sf, s)))


def _net_ticks(rho: int, n: int) -> str:
    """CTEs: riders of the network after n ticks, as r{n}."""
    base = _net_sql(rho).split("SELECT q.id AS qid")[0].rstrip()
    along = lambda k: f"CASE WHEN len > 0 THEN round(speed * (b.{k} - a.{k}) / len) ELSE 0 END AS v{k}"
    out = f"""{base}, el AS (SELECT edge, src, dst, sqrt((b.x - a.x) * (b.x - a.x) + (b.y - a.y) * (b.y - a.y)) AS len FROM ed JOIN nd a ON a.node = src JOIN nd b ON b.node = dst),
wy AS (SELECT node, list_sort(list({{'edge': edge, 'dst': dst}})) AS ways FROM (SELECT edge, src AS node, dst FROM ed UNION ALL SELECT edge, dst, src FROM ed) GROUP BY node),
p0 AS (SELECT o.id, o.edge, el.src, el.dst, len, f * len AS went, (20 * (1 + {sql('v0s', 'o.id')} % 10))::DOUBLE AS speed, g.x, g.y FROM o JOIN el USING (edge) JOIN g USING (id)),
r0 AS (SELECT p0.*, {along('x')}, {along('y')} FROM p0 JOIN nd a ON a.node = src JOIN nd b ON b.node = dst)"""
    for t in range(1, n + 1):
        out += f""", m{t} AS (SELECT * REPLACE (went + speed AS went, x + vx AS x, y + vy AS y) FROM r{t - 1}),
t{t} AS (SELECT id, dst AS src, ways[{sql(f'n{t}')} % len(ways) + 1] AS way, (20 * (1 + {sql(f'v{t}s')} % 10))::DOUBLE AS speed FROM m{t} JOIN wy ON node = dst WHERE went >= m{t}.len),
w{t} AS (SELECT t.id, t.way.edge AS edge, t.src, t.way.dst AS dst, el.len, 0.0::DOUBLE AS went, speed FROM t{t} t JOIN el ON el.edge = t.way.edge),
r{t} AS (SELECT * FROM m{t} WHERE went < len UNION ALL SELECT w{t}.*, a.x, a.y, {along('x')}, {along('y')} FROM w{t} JOIN nd a ON a.node = src JOIN nd b ON b.node = dst)"""
    return out + " "


_NET3 = _net_ticks(network.SHAPES["sparse"], 3) + _PER % _pairs_sql("r3", chosen_sql("q3", 0.5), 632)


@register("network_tick3", _NET3)
def _net3(spark, sf):
    n = network.build(spark, sf, "sparse")
    for t in range(1, 4):
        n, _ = network.step(n, t)
    return metrics.neighbours(keyed.uniform_grid(n.objects.select("id", "x", "y"), n.queries(None, 0.5, 3)))


register("network_tick3_moving_tree", _NET3)(lambda spark, sf: _driven(network.build(spark, sf, "sparse"), "moving_tree", 3))


@register("network_tick3_dual_tree", _NET3)
def _net3_dual(spark, sf):
    n = network.build(spark, sf, "sparse")
    return _driven(n, "dual_tree", 3, space=(0.0, float(n.side), 0.0), top_speed=200.0, lifetime=2)


register("fish_avoid", f"WITH {UNI}, a AS ({_pairs_sql('p0', 'true', 25)}) SELECT * FROM a WHERE qid <> pid")(
    lambda spark, sf: (lambda f: fish.neighbours(f, f, fish.ALPHA))(_once(spark, sf, "fish", lambda: staged(fish.build(spark, sf)[0], "fish"))))


@register("fish_attract", f"WITH {UNI}, a AS ({_pairs_sql('p0', 'true', 25)}), l AS (SELECT * FROM p0 WHERE id NOT IN (SELECT qid FROM a WHERE qid <> pid)) SELECT q.id AS qid, p.id AS pid FROM l q JOIN p0 p ON p.x BETWEEN q.x - 160 AND q.x + 160 AND p.y BETWEEN q.y - 160 AND q.y + 160 WHERE p.id <> q.id")
def _attract(spark, sf):
    f = _once(spark, sf, "fish", lambda: staged(fish.build(spark, sf)[0], "fish"))
    near = fish.neighbours(f, f, fish.ALPHA).select("qid").distinct()
    return fish.neighbours(f, f.join(near, F.col("id") == F.col("qid"), "left_anti"), fish.RHO)


def _fish_sql() -> str:
    pull = lambda pairs: f"SELECT qid, sum(CASE WHEN d > 0 THEN dx / d ELSE 0 END) AS sx, sum(CASE WHEN d > 0 THEN dy / d ELSE 0 END) AS sy FROM (SELECT qid, dx, dy, sqrt(dx * dx + dy * dy) AS d FROM (SELECT qid, p.x - q.x AS dx, p.y - q.y AS dy FROM ({pairs}) k JOIN p0 q ON q.id = qid JOIN p0 p ON p.id = pid)) GROUP BY qid"
    unit = lambda v, n: f"CASE WHEN {n} > 0 THEN {v} / {n} ELSE 0 END"
    return f"""WITH {UNI}, near AS (SELECT * FROM ({_pairs_sql('p0', 'true', 25)}) WHERE qid <> pid), away AS ({pull('SELECT * FROM near')}),
l AS (SELECT * FROM p0 WHERE id NOT IN (SELECT qid FROM away)),
far AS (SELECT q.id AS qid, p.id AS pid FROM l q JOIN p0 p ON p.x BETWEEN q.x - 160 AND q.x + 160 AND p.y BETWEEN q.y - 160 AND q.y + 160 WHERE p.id <> q.id),
turn AS (SELECT qid, -sx AS sx, -sy AS sy FROM away UNION ALL SELECT * FROM ({pull('SELECT * FROM far')})),
goal AS (SELECT s_suppkey AS goal, ({sql('gx', 's_suppkey')} % side)::DOUBLE AS gx, ({sql('gy', 's_suppkey')} % side)::DOUBLE AS gy FROM supplier, space WHERE s_suppkey < 10),
f AS (SELECT p0.*, id % 10 = 0 AS informed, gx, gy, sx, sy, sqrt(sx * sx + sy * sy) AS n, sqrt(vx * vx + vy * vy) AS old, sqrt((gx - x) * (gx - x) + (gy - y) * (gy - y)) AS g FROM p0 LEFT JOIN goal ON goal = (id // 10) % 10 LEFT JOIN turn ON qid = id),
e AS (SELECT *, CASE WHEN n > 0 THEN sx / n ELSE {unit('vx', 'old')} END + CASE WHEN informed AND g > 0 THEN (gx - x) / g * 0.5 ELSE 0 END AS dx, CASE WHEN n > 0 THEN sy / n ELSE {unit('vy', 'old')} END + CASE WHEN informed AND g > 0 THEN (gy - y) / g * 0.5 ELSE 0 END AS dy FROM f),
v AS (SELECT *, sqrt(dx * dx + dy * dy) AS k FROM e),
w AS (SELECT * REPLACE (round({unit('dx', 'k')} * 20) AS vx, round({unit('dy', 'k')} * 20) AS vy) FROM v)
SELECT id, (((x + vx) % side) + side) % side AS x, (((y + vy) % side) + side) % side AS y, vx, vy, informed, gx, gy FROM w, space"""


@register("fish_step", _fish_sql())
def _fish_step(spark, sf):
    f, side = fish.build(spark, sf)
    return fish.step(staged(f, "fish"), side)


# Natural columns ----------------------------------------------------------------------------------


def _natural(points: DataFrame, half: Rect, asking: DataFrame | None = None) -> DataFrame:
    """Columns of unlike scales: cells take each axis in units of its own half side."""
    return keyed.grid_classes(points, half.over(asking if asking is not None else points), wide=2 * half.hx, tall=2 * half.hy)


def _natural_sql(src: str, key: str, x: str, y: str, hx: float, hy: float, where: str = "true") -> str:
    return f"WITH t AS (SELECT {key} AS id, ({x})::DOUBLE AS x, ({y})::DOUBLE AS y, {where} AS asks FROM {src}) SELECT q.id AS qid, p.id AS pid FROM t q JOIN t p ON p.x BETWEEN q.x - {hx} AND q.x + {hx} AND p.y BETWEEN q.y - {hy} AND q.y + {hy} WHERE q.asks"


def _days(c: str):
    return F.datediff(F.col(c), F.lit("1995-01-01")).cast("double")


@register("orders_date_price", _natural_sql("orders", "o_orderkey", "date_diff('day', DATE '1995-01-01', o_orderdate::DATE)", "o_totalprice", 7, 5000))
def _orders(spark, sf):
    o = testdata.table(spark, sf, "orders").select(F.col("o_orderkey").alias("id"), _days("o_orderdate").alias("x"), F.col("o_totalprice").alias("y"))
    return _natural(o, Rect(7.0, 5000.0))


_LID = "((l_orderkey * 8 + l_linenumber) * 100000 + l_partkey) * 10000 + l_suppkey"


@register("lineitem_date_price", _natural_sql("lineitem", _LID, "date_diff('day', DATE '1995-01-01', l_shipdate::DATE)", "l_extendedprice", 3, 500, "l_returnflag = 'A'"))
def _lines(spark, sf):
    li = testdata.table(spark, sf, "lineitem")
    p = li.select(testdata.packed_lineitem(li).alias("id"), _days("l_shipdate").alias("x"), F.col("l_extendedprice").alias("y"), "l_returnflag")
    return _natural(p.drop("l_returnflag"), Rect(3.0, 500.0), p.where("l_returnflag = 'A'"))


@register("events_time_value", _natural_sql("events", "event_id", "epoch(ts)", "value", 1800, 5, "event_type = 'error'"))
def _event_points(spark, sf):
    e = testdata.table(spark, sf, "events")
    p = e.select(F.col("event_id").alias("id"), (F.unix_micros(F.col("ts").cast("timestamp")) / 1_000_000).alias("x"), F.col("value").alias("y"), "event_type")
    return _natural(p.drop("event_type"), Rect(1800.0, 5.0), p.where("event_type = 'error'"))


register("part_boxes", _natural_sql("part", "p_partkey", "p_size", "p_retailprice", 2, 5))(
    lambda spark, sf: _natural(testdata.points(testdata.table(spark, sf, "part"), "p_partkey", "p_size", "p_retailprice"), Rect(2.0, 5.0)))


@register("bichromatic_part_orders", """SELECT p.p_partkey AS qid, o.o_orderkey AS pid FROM part p JOIN orders o
ON date_diff('day', DATE '1995-01-01', o.o_orderdate::DATE) BETWEEN p.p_size * 40 - 20 AND p.p_size * 40 + 20 AND o.o_totalprice BETWEEN p.p_retailprice * 100 - 9000 AND p.p_retailprice * 100 + 9000""")
def _bichromatic(spark, sf):
    """Queries from one relation, points from another."""
    part, orders = testdata.table(spark, sf, "part"), testdata.table(spark, sf, "orders")
    q = part.select(F.col("p_partkey").alias("id"), (F.col("p_size") * 40).cast("double").alias("x"), (F.col("p_retailprice") * 100).alias("y"))
    o = orders.select(F.col("o_orderkey").alias("id"), _days("o_orderdate").alias("x"), F.col("o_totalprice").alias("y"))
    return _natural(o, Rect(20.0, 9000.0), q)


# Measures ------------------------------------------------------------------------------------------


def _pairs(spark, sf) -> DataFrame:
    return _once(spark, sf, "pairs", lambda: staged(keyed.uniform_grid(uni(spark, sf).objects, uni_queries(spark, sf)), "pairs"))


register("neighbours_per_querier", _PER % PAIRS0)(lambda spark, sf: metrics.neighbours(_pairs(spark, sf)))
_CELLS = f"WITH {UNI} SELECT floor(x / 400)::BIGINT AS cx, floor(y / 400)::BIGINT AS cy, count(*) AS n FROM p0 GROUP BY ALL"
register("cell_histogram", _CELLS)(lambda spark, sf: metrics.cells(uni(spark, sf).objects, 400))
register("topk_dense_cells", f"SELECT * FROM ({_CELLS}) ORDER BY n DESC, cx, cy LIMIT 10")(lambda spark, sf: fetch.densest(metrics.cells(uni(spark, sf).objects, 400), 10))
register("result_digest", f"SELECT count(*) AS n, sum(qid * 31 + pid)::BIGINT AS checksum FROM ({PAIRS0})")(lambda spark, sf: sinks.digest(_pairs(spark, sf)))


@register("replication_tile_merge", f"""WITH {UNI}, q AS (SELECT * FROM p0 WHERE {chosen_sql('q0', 0.5)}),
t AS (SELECT id, unnest(range(floor((x - 200) / 500)::BIGINT, floor((x + 200) / 500)::BIGINT + 1)) AS cx, y FROM q),
u AS (SELECT id, cx, unnest(range(floor((y - 200) / 500)::BIGINT, floor((y + 200) / 500)::BIGINT + 1)) AS cy FROM t)
SELECT count(*) AS tiles, count(DISTINCT (id, (((cx * 32 + cy) % 8) + 8) % 8)) AS copies, count(DISTINCT id) AS boxes FROM u""")
def _replication(spark, sf):
    q = uni_queries(spark, sf)
    t = keyed._cells(q, 500.0, 500.0).withColumn("part", F.pmod(F.col("cx") * 32 + F.col("cy"), F.lit(8)))
    return t.agg(F.count(F.lit(1)).alias("tiles"), F.count_distinct("qid", "part").alias("copies"), F.count_distinct("qid").alias("boxes"))


def _quarters(side: float) -> partition.Leaves:
    half = float(side // 2)
    return partition.Leaves(partition.Split("x", half, partition.Split("y", half, 0, 1), partition.Split("y", half, 2, 3)), 4)


@register("halo_rows", f"""WITH {UNI}, h AS (SELECT id, x, y, (side // 2)::DOUBLE AS m FROM p0, space),
l AS (SELECT 0 AS leaf, x - 200 <= m AND y - 200 <= m AS inn FROM h UNION ALL SELECT 1, x - 200 <= m AND y + 200 >= m FROM h UNION ALL SELECT 2, x + 200 >= m AND y - 200 <= m FROM h UNION ALL SELECT 3, x + 200 >= m AND y + 200 >= m FROM h)
SELECT leaf::INTEGER AS leaf, count(*) AS n FROM l WHERE inn GROUP BY leaf""")
def _halo(spark, sf):
    u = uni(spark, sf)
    return partition.halo(u.objects, _quarters(u.side), uni_queries(spark, sf)).groupBy("leaf").agg(F.count(F.lit(1)).alias("n"))


def _counted_leaves(n: int) -> int:
    """Eight leaves, more where a leaf would hold more than a task's worth of points."""
    return max(8, -(-n // partition.ROWS_PER_LEAF))


@register("work_counters")
def _counters(spark, sf) -> DataFrame:
    """Work of every kernel on the same leaves: candidates, box tests, false positives, pairs."""
    out = None
    for name in ("sorted_scan", "uniform_grid", "zcurve", "packed_tree", "quantised_tree", "sweep_list", "sweep_striped", "sweep_forward", "tile_merge", "twin_tree"):
        c = partition.kernel_counters(name, uni(spark, sf).objects, uni_queries(spark, sf), leaves=_counted_leaves(uni(spark, sf).n)).groupBy("counter").agg(F.sum("value").alias("value")).withColumn("method", F.lit(name))
        out = c if out is None else out.unionByName(c)
    return out


@register("work_counters_pairs", f"SELECT unnest(['sorted_scan', 'twin_tree', 'zcurve']) AS method, (SELECT count(*) FROM ({PAIRS0}))::BIGINT AS pairs, (WITH {UNI} SELECT count(*) FROM p0 WHERE {chosen_sql('q0', 0.5)})::BIGINT AS queries, true AS enough")
def _counted_pairs(spark, sf) -> DataFrame:
    """The counters that do not depend on a method's structure: pairs found, queries, and candidates of at least as many."""
    out = None
    for name in ("sorted_scan", "twin_tree", "zcurve"):
        c = partition.kernel_counters(name, uni(spark, sf).objects, uni_queries(spark, sf), leaves=_counted_leaves(uni(spark, sf).n))
        of = lambda k: F.sum(F.when(F.col("counter") == k, F.col("value")).otherwise(0))
        row = c.agg(F.lit(name).alias("method"), of("pairs").alias("pairs"), of("queries").alias("queries"), (F.sum(F.when(~F.col("counter").isin("pairs", "queries", "points"), F.col("value"))) >= of("pairs")).alias("enough"))
        out = row if out is None else out.unionByName(row)
    return out


@register("false_positives_bounds", f"SELECT unnest([1, 2, 4])::INTEGER AS qbytes, (SELECT count(*) FROM ({PAIRS0}))::BIGINT AS pairs, true AS covered")
def _false_bounds(spark, sf):
    """No pair is lost by quantised boxes: candidates hold all pairs at 1, 2 and 4 bytes."""
    return _false(spark, sf).select("qbytes", "pairs", (F.col("candidates") >= F.col("pairs")).alias("covered"))


@register("false_positives")
def _false(spark, sf):
    t = trees.point_tree(uni(spark, sf).objects)
    out = None
    for b in (1, 2, 4):
        c = trees.quantised_candidates(t, uni_queries(spark, sf), b).agg(F.lit(b).alias("qbytes"), F.count(F.lit(1)).alias("candidates"), F.count_if(inside()).alias("pairs"))
        out = c if out is None else out.unionByName(c)
    return out


# Events as lines of a ledger: the user gives the method, the type the phase, the hour the tick. Seconds are multiples of 1/64, so that sums are exact in any order.
_LEDGER_SQL = """(SELECT 's0' AS run, CASE user_id % 3 WHEN 0 THEN 'packed_tree' WHEN 1 THEN 'twin_tree' ELSE 'dual_tree' END AS method, 'events' AS workload,
  floor((epoch(ts) - 1704067200) / 3600)::INTEGER AS tick, CASE event_type WHEN 'signup' THEN 'build' WHEN 'view' THEN 'query' ELSE 'update' END AS phase, floor(value * 64) / 64 AS seconds FROM events) l"""


def _ledger(spark, sf) -> DataFrame:
    method = F.when(F.col("user_id") % 3 == 0, "packed_tree").when(F.col("user_id") % 3 == 1, "twin_tree").otherwise("dual_tree")
    phase = F.when(F.col("event_type") == "signup", "build").when(F.col("event_type") == "view", "query").otherwise("update")
    tick = F.floor((F.unix_seconds(F.col("ts").cast("timestamp")) - 1704067200) / 3600).cast("int")
    return testdata.table(spark, sf, "events").select(
        F.lit("s0").alias("run"), method.alias("method"), F.lit("events").alias("workload"), tick.alias("tick"), phase.alias("phase"),
        (F.floor(F.col("value") * 64) / 64).alias("seconds"), F.expr("cast(map() AS map<string, double>)").alias("metrics"))


register("ledger_rollup", f"SELECT method, phase, sum(seconds) AS seconds, count(*) AS n FROM {_LEDGER_SQL} GROUP BY ROLLUP (method, phase)")(lambda spark, sf: metrics.rollup(_ledger(spark, sf)))
register("ledger_summary", f"SELECT workload, method, avg(s) AS mean, min(s) AS least, max(s) AS greatest FROM (SELECT run, workload, method, tick, sum(seconds) AS s FROM {_LEDGER_SQL} GROUP BY ALL) GROUP BY ALL")(lambda spark, sf: metrics.summarise(_ledger(spark, sf)))


@register("grouping_sets_report", f"SELECT method, phase, tick, sum(seconds) AS seconds FROM {_LEDGER_SQL} GROUP BY GROUPING SETS ((method, phase), (method, tick), ())")
def _sets(spark, sf):
    _ledger(spark, sf).createOrReplaceTempView("tick_ledger")
    return spark.sql("SELECT method, phase, tick, sum(seconds) AS seconds FROM tick_ledger GROUP BY GROUPING SETS ((method, phase), (method, tick), ())")


# Around the methods --------------------------------------------------------------------------------

register("set_diff_methods", f"SELECT qid, pid, 'left' AS side FROM ({PAIRS0}) WHERE false")(lambda spark, sf: sinks.differ(_pairs(spark, sf), trees.packed_tree(uni(spark, sf).objects, uni_queries(spark, sf))))
register("late_fetch", f"SELECT k.qid, k.pid, a.o_totalprice AS q_o_totalprice, a.o_orderpriority AS q_o_orderpriority, b.o_totalprice AS p_o_totalprice, b.o_orderpriority AS p_o_orderpriority FROM ({PAIRS0}) k JOIN orders a ON a.o_orderkey = k.qid JOIN orders b ON b.o_orderkey = k.pid")(
    lambda spark, sf: fetch.fetched(_pairs(spark, sf), testdata.table(spark, sf, "orders"), "o_orderkey", ["o_totalprice", "o_orderpriority"]))
register("nearest_pairs", f"""WITH {UNI}, k AS ({_pairs_sql('p0', chosen_sql('q0', 0.5))}), d AS (SELECT qid, pid, (b.x - a.x) ** 2 + (b.y - a.y) ** 2 AS d2 FROM k JOIN p0 a ON a.id = qid JOIN p0 b ON b.id = pid WHERE qid <> pid),
r AS (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY d2, pid) AS k FROM d) SELECT qid, k::INTEGER AS k, pid, d2 FROM r WHERE k <= 3""")(lambda spark, sf: fetch.nearest(_pairs(spark, sf), uni(spark, sf).objects, 3))
register("queriers_without_neighbours", f"WITH {UNI}, k AS ({_pairs_sql('p0', chosen_sql('q0', 0.5))}) SELECT id FROM p0 WHERE {chosen_sql('q0', 0.5)} AND id NOT IN (SELECT qid FROM k WHERE qid <> pid)")(
    lambda spark, sf: uni_queries(spark, sf).select(F.col("qid").alias("id")).join(_pairs(spark, sf).where("qid <> pid").select(F.col("qid").alias("id")), "id", "left_anti"))
register("props_json", "SELECT event_type, count(*) AS n, sum((props->>'$.k')::BIGINT)::BIGINT AS k FROM events GROUP BY event_type")(
    lambda spark, sf: testdata.table(spark, sf, "events").groupBy("event_type").agg(F.count(F.lit(1)).alias("n"), F.sum(F.get_json_object("props", "$.k").cast("long")).alias("k")))


def _ev(spark, sf) -> DataFrame:
    return testdata.table(spark, sf, "events").withColumn("ts", F.col("ts").cast("timestamp"))


_TUMBLE = "SELECT (floor(epoch(ts) / 3600) * 3600)::BIGINT AS tick_start, count(*) AS n, round(sum(value), 6) AS total FROM events GROUP BY 1"
register("tumbling_ticks", _TUMBLE)(lambda spark, sf: ticks.tumbling(_ev(spark, sf)).withColumn("total", F.round("total", 6)))
register("sliding_ticks", "SELECT (b - 900 * k)::BIGINT AS tick_start, count(*) AS n FROM (SELECT floor(epoch(ts) / 900)::BIGINT * 900 AS b FROM events), range(4) t(k) GROUP BY 1")(lambda spark, sf: ticks.sliding(_ev(spark, sf)))
register("session_ticks", """WITH g AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER w < INTERVAL 4 HOUR THEN 0 ELSE 1 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
s AS (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts) AS k FROM g) SELECT user_id, floor(epoch(min(ts)))::BIGINT AS began, count(*) AS n FROM s GROUP BY user_id, k""")(lambda spark, sf: ticks.sessions(_ev(spark, sf)))
register("last_position_asof", "SELECT user_id, max_by(event_id, (ts, event_id)) AS event_id, max_by(value, (ts, event_id)) AS value FROM events WHERE ts <= TIMESTAMP '2024-01-15 00:00:00' GROUP BY user_id")(
    lambda spark, sf: ticks.last_positions(_ev(spark, sf), F.lit("2024-01-15 00:00:00").cast("timestamp")))


@register("stream_tumbling", _TUMBLE)
def _stream(spark, sf):
    """The tumbling ticks by Structured Streaming over the events file."""
    schema = testdata.table(spark, sf, "events").schema
    events = spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").parquet(sf).withColumn("ts", F.col("ts").cast("timestamp"))
    name = f"ticks_{uuid.uuid4().hex}"
    q = ticks.tumbling(events).writeStream.outputMode("complete").format("memory").queryName(name).option("checkpointLocation", f"{shared_root(spark)}/{name}").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.table(name).withColumn("total", F.round("total", 6))
