"""Methods over the uniform workload against known digests, plans, updates, partitions, streams."""

import pytest
from pyspark.sql import functions as F

from tickjoin import catalog, sinks
from tickjoin.model import PerRow, Rect, square
from tickjoin.operators import all_events, keyed, moving, trees
from tickjoin.plans import partition, planner, runner, updates
from tickjoin.streaming import ticks
from tickjoin.workloads import uniform

SF = "/root/testdata/sf0.001"
TICK0 = (12475, 297124379)
STATIC = [n for n in catalog.ORACLES if catalog.ORACLES[n] == catalog.PAIRS0]


def digest(df):
    return tuple(sinks.digest(df).first())


@pytest.mark.parametrize("name", ["join_uniform_grid", "join_sorted_scan", "join_zcurve", "join_zcurve_single", "join_quantised_tree", "join_twin_tree_clip", "join_tile_merge_tiled", "join_sweep_list", "parallel_twin_tree", "sql_tick_join"])
def test_static(spark, sf, name):
    assert digest(catalog.QUERIES[name](spark, sf)) == TICK0


def test_all_static_share_one_oracle():
    assert len(STATIC) >= 30


@pytest.mark.parametrize("name", ["join_moving_tree", "join_dual_tree"])
def test_moving(spark, sf, name):
    assert digest(catalog.QUERIES[name](spark, sf)) == (12930, 307191193)


def test_predict(spark, sf):
    assert digest(catalog.QUERIES["predict_static_grid_k10"](spark, sf)) == (7665, 185588541)


def points(spark, rows):
    return spark.createDataFrame(rows, "id long, x double, y double")


def test_borders_nulls_and_nan(spark):
    p = points(spark, [(1, 0.0, 0.0), (2, 10.0, 10.0), (3, None, 1.0), (4, float("nan"), 1.0), (5, -10.0, -10.0), (6, 10.0, -10.0), (7, 10.001, 0.0)])
    q = square(20).over(p.where("id = 1"))
    for join in (keyed.brute, keyed.uniform_grid, keyed.sorted_scan, trees.packed_tree, trees.twin_tree, planner.rewrite):
        assert sorted(r.pid for r in join(p, q).collect()) == [1, 2, 5, 6]


def test_empty_sides(spark):
    none = points(spark, [])
    some = points(spark, [(1, 0.0, 0.0)])
    for a, b in ((none, some), (some, none), (none, none)):
        assert keyed.uniform_grid(a, square(2).over(b)).count() == 0
        assert trees.packed_tree(a, square(2).over(b)).count() == 0


def test_wide_boxes_and_rows_of_own_size(spark):
    p = points(spark, [(i, float(i % 100), float(i // 100)) for i in range(2000)])
    q = PerRow("hx", "hy").over(p.where("id % 50 = 0").withColumn("hx", F.when(F.col("id") == 0, 500.0).otherwise(1.0)).withColumn("hy", F.lit(1.0)))
    assert digest(planner.rewrite(p, q)) == digest(keyed.brute(p, q))


def test_relational_plans_have_no_nested_loops_or_python(spark, sf):
    u = catalog.uni(spark, sf)
    q = catalog.uni_queries(spark, sf)
    for df in (keyed.uniform_grid(u.objects, q), keyed.sorted_scan(u.objects, q), keyed.zcurve(u.objects, q, space=(0, 0, u.side)), trees.packed_tree(u.objects, q)):
        plan = df._jdf.queryExecution().executedPlan().toString()
        for bad in ("BroadcastNestedLoopJoin", "CartesianProduct", "Python", "Arrow"):
            assert bad not in plan


def test_tree_invariants(spark, sf):
    t = trees.point_tree(catalog.uni(spark, sf).objects, 8, 4)
    leaf = t.members.join(t.nodes[0].select(F.col("node").alias("leaf"), *[F.col(c).alias("n" + c) for c in ("xlo", "xhi", "ylo", "yhi")]), "leaf")
    assert leaf.where("x < nxlo or x > nxhi or y < nylo or y > nyhi").count() == 0
    assert t.members.groupBy("leaf").count().where("count > 8").count() == 0
    assert t.counts[-1] == 1 and t.nodes[-1].first().n == 1500


def test_partition_covers_and_homes_once(spark, sf):
    u, q = catalog.uni(spark, sf), catalog.uni_queries(spark, sf)
    for r in (1, 3, 16):
        s = partition.fit(u.objects, r)
        assert len(s.regions()) == r
        assert partition.homed(q, s).count() == q.count()
        assert partition.halo(u.objects, s, q).select("id").distinct().count() == u.n
        assert digest(partition.kernel_join("sorted_scan", u.objects, q, split=s)) == TICK0


def test_moving_bounds_hold_members(spark, sf):
    u, (objects, ups) = catalog.uni(spark, sf), catalog.uni_trace(spark, sf)
    s = moving.apply_tree(moving.open_tree(u.objects, 0, shards=2, capacity=16), ups[0], 1)
    assert s.members.groupBy("shard", "leaf").count().where("count > 16").count() == 0
    b = moving.bounds_at(s.leaves, 9).select("shard", "leaf", *["xlo", "xhi", "ylo", "yhi"])
    j = s.members.join(b, ["shard", "leaf"]).withColumn("px", F.col("x") + F.col("vx") * (9 - F.col("ref"))).withColumn("py", F.col("y") + F.col("vy") * (9 - F.col("ref")))
    assert j.count() == u.n and j.where("px < xlo - 1e-9 or px > xhi + 1e-9 or py < ylo - 1e-9 or py > yhi + 1e-9").count() == 0


def test_updates(spark):
    base = spark.createDataFrame([(1, 0.0, 0.0, 1.0, 1.0), (2, 5.0, 5.0, 0.0, 0.0)], "id long, x double, y double, vx double, vy double")
    rows = [(1, 0, "velocity", 1, None, None, 9.0, None), (1, 1, "velocity", 1, None, None, 7.0, None), (1, 0, "delete", 2, None, None, None, None), (1, 0, "insert", 3, 1.0, 1.0, 0.0, 0.0), (1, 0, "position", 99, 1.0, 1.0, None, None)]
    u = spark.createDataFrame(rows, "tick int, seq long, kind string, id long, x double, y double, vx double, vy double")
    got = {r.id: (r.x, r.vx, r.vy) for r in updates.applied(base, u).collect()}
    assert got == {1: (0.0, 7.0, 1.0), 3: (1.0, 0.0, 0.0)}
    assert updates.for_static(u).groupBy("kind").count().where("kind in ('velocity', 'position')").count() == 0
    assert updates.unknown(base, u).collect()[0].n == 1


def test_runner_methods_agree(spark, sf):
    u = uniform.build(spark, sf, n=300)
    methods = [runner.Static("grid", keyed.uniform_grid), runner.Moving("dual_tree", "dual", space=(0.0, u.side, 0.0), top_speed=200.0)]
    ledger, results = runner.run(u, methods, 2)
    assert all(len(set(r.values())) == 1 for r in results)
    assert {r[4] for r in ledger.rows} == {"build", "query", "update"}


def test_stream_joins_each_batch(spark, tmp_path):
    rows = [(i, float(i), 0.0, 100 * b) for b in range(3) for i in range(10)]
    for b in range(3):
        spark.createDataFrame(rows[10 * b:10 * b + 10], "id long, x double, y double, at long").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema("id long, x double, y double, at long").option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    seen = []
    q = ticks.joined_ticks(stream, Rect(1.0, 1.0), keyed.uniform_grid, lambda df, n: seen.append(df.count()), str(tmp_path / "cp"))
    q.awaitTermination()
    assert seen == [28, 28, 28]


def test_late_reports_are_counted(spark):
    keep = ticks.LatePositions(spark)
    f = lambda rows: spark.createDataFrame(rows, "id long, x double, y double, at long")
    keep.take(f([(1, 0.0, 0.0, 10)]))
    got = keep.take(f([(1, 5.0, 0.0, 20), (2, 1.0, 1.0, 3)]), horizon=5)
    assert keep.dropped == 1 and got.collect()[0].x == 5.0


def test_loop_runs_any_workload_and_releases(spark, sf):
    """Static and moving methods agree on hotspots and on a road network; folders of past ticks go."""
    from tickjoin import session
    from tickjoin.workloads import gaussian, network

    g, n = gaussian.build(spark, sf, 10), network.build(spark, sf, "sparse")
    for w, opts in ((g, None), (n, {"space": (0.0, float(n.side), 0.0), "top_speed": 200.0})):
        methods = [runner.Static("grid", keyed.uniform_grid), runner.Moving("moving_tree", "tree")] + ([runner.Moving("dual_tree", "dual", **opts)] if opts else [])
        before = session.mark()
        ledger, results = runner.run(w, methods, 3)
        assert all(len(set(r.values())) == 1 for r in results) and results[-1]["grid"] > 0
        assert {r[2] for r in ledger.rows} == {w.name} and all(r[5] > 0 for r in ledger.rows if r[4] == "update")
        staged = session._written[before:]
        assert staged.count("") > len(staged) // 2


def test_stored_traces_run_as_workloads(spark, sf):
    from tickjoin.session import shared_root
    from tickjoin.sources import trace
    from tickjoin.workloads import uniform

    u = uniform.build(spark, sf)
    objects, ups = [u.objects], []
    for t in range(2):
        o, up = u.step(objects[-1], t)
        objects.append(o)
        ups.append(up)
    path = f"{shared_root(spark)}/replay"
    trace.write(path, u.objects, [u.queries(o, 0.5, t) for t, o in enumerate(objects[:2])], ups, "overwrite")
    methods = lambda: [runner.Static("grid", keyed.uniform_grid), runner.Moving("moving_tree", "tree")]
    assert runner.run(runner.Replay(trace.Trace(spark, path)), methods(), 2)[1] == runner.run(u, methods(), 2)[1]


def test_profile_counts_work(spark):
    from tickjoin import metrics

    with metrics.profile(spark) as p:
        spark.range(200_000).repartition(4).selectExpr("sum(id)").collect()
    assert p["stages"] >= 2 and p["shuffle_write_bytes"] > 0 and p["task_seconds"] > 0


def test_leaves_follow_the_rows(spark):
    from tickjoin.plans import partition

    assert partition.leaves_for(spark.range(10)) == partition.LEAST_LEAVES
    assert partition.leaves_for(spark.range(partition.ROWS_PER_LEAF * 40 + 1)) == 41


def test_trees_on_one_line(spark):
    """All points share x, so every member falls into the last slab; the root keeps number 0."""
    p = spark.range(1000).select("id", F.lit(5.0).alias("x"), F.col("id").cast("double").alias("y"))
    q = square(10).over(p.where("id % 10 = 0"))
    want = sorted(map(tuple, keyed.brute(p, q).collect()))
    assert len(want) == 1095
    for join in (trees.packed_tree, trees.quantised_tree, trees.twin_tree):
        assert sorted(map(tuple, join(p, q, capacity=8, fanout=8).collect())) == want


def test_dual_tree_runs(spark):
    """Small batches write about their own rows; epochs turn, rows move, and the results stay exact."""
    u = uniform.build(spark, SF)
    objects = u.objects
    s = moving.open_dual(objects, 0, lifetime=3, leaf=16, space=(0.0, u.side, 0.0), top_speed=200.0)
    n, told = objects.count(), 0
    for t in range(7):
        objects, ups = u.step(objects, t, 0.01)
        s = moving.apply_dual(s, ups, t + 1)
        told += ups.count()
        if (t + 1) // 3 < 2:
            assert 0 < s.written <= told < n
    assert {r.epoch for r in s.runs} <= {1, 2}
    # What is live is each object once.
    live = moving._all([moving._live(s, r).select("id") for r in s.runs])
    assert live.count() == live.distinct().count() == n
    q = u.queries(objects, 0.5, 7)
    assert digest(moving.join_dual(s, q, 7)) == digest(keyed.uniform_grid(objects.select("id", "x", "y"), q))


def test_dual_tree_deletes_and_inserts(spark):
    rows = [(i, float(i), float(i), 0.0, 0.0) for i in range(10)]
    s = moving.open_dual(spark.createDataFrame(rows, "id long, x double, y double, vx double, vy double"), 0, leaf=2, space=(0.0, 100.0, 0.0), top_speed=1.0)
    batch = lambda rows: spark.createDataFrame(rows, "tick int, seq long, kind string, id long, x double, y double, vx double, vy double")
    s = moving.apply_dual(s, batch([(1, 0, "delete", 3, None, None, None, None), (1, 1, "velocity", 4, 4.0, 4.0, 1.0, 0.0), (1, 2, "velocity", 99, 4.0, 4.0, 1.0, 0.0)]), 1)
    s = moving.apply_dual(s, batch([(2, 0, "insert", 3, 50.0, 50.0, 0.0, 0.0), (2, 1, "velocity", 5, 5.0, 5.0, 0.0, 1.0), (2, 2, "delete", 6, None, None, None, None)]), 2)
    s = moving.apply_dual(s, batch([]), 4)
    box = spark.createDataFrame([(1, 0.0, 100.0, 0.0, 100.0), (2, 49.0, 51.0, 49.0, 51.0), (3, 7.0, 7.0, 4.0, 4.0)], "qid long, xlo double, xhi double, ylo double, yhi double")
    got = sorted(map(tuple, moving.join_dual(s, box, 4).collect()))
    assert got == [(1, i) for i in (0, 1, 2, 3, 4, 5, 7, 8, 9)] + [(2, 3), (3, 4)]


@pytest.mark.parametrize("opts", [{}, {"tighten": False, "split": "plain"}])
def test_moving_tree_leaf_emptied_by_a_batch(spark, opts):
    """The leaf of the greatest number loses all its members, by deletes and by moves."""
    rows = [(i, float(i), 0.0, 0.0, 0.0) for i in range(6)]
    s = moving.open_tree(spark.createDataFrame(rows, "id long, x double, y double, vx double, vy double"), 0, shards=1, capacity=2, **opts)
    last = [r.id for r in s.members.where("leaf = 2").collect()]
    assert len(last) == 2
    batch = [(1, 0, "delete", last[0], None, None, None, None), (1, 1, "position", last[1], 0.0, 0.0, 0.0, 0.0)]
    s = moving.apply_tree(s, spark.createDataFrame(batch, "tick int, seq long, kind string, id long, x double, y double, vx double, vy double"), 1)
    box = spark.createDataFrame([(1, -1.0, 100.0, -1.0, 1.0)], "qid long, xlo double, xhi double, ylo double, yhi double")
    assert sorted(r.pid for r in moving.join_tree(s, box, 1).collect()) == sorted(set(range(6)) - {last[0]})


@pytest.mark.parametrize("name", ["gaussian_h1", "gaussian_h10", "gaussian_h100", "gaussian_salted_h1"])
def test_gaussian_counts_all_objects(spark, sf, name):
    """Points and queriers are the objects of all insertion ticks, as in SQL."""
    from tickjoin.workloads import gaussian

    g = gaussian.build(spark, sf, {"gaussian_h10": 10, "gaussian_h100": 100}.get(name, 1))
    want = keyed.brute(g.all, g.queries()).groupBy("qid").count()
    assert sorted(map(tuple, catalog.QUERIES[name](spark, sf).collect())) == sorted(map(tuple, want.collect()))


@pytest.mark.parametrize("name", ["ledger_rollup", "ledger_summary", "grouping_sets_report"])
def test_ledgers_read_the_events(spark, sf, name):
    import duckdb

    df = catalog.QUERIES[name](spark, sf)
    assert any(f.endswith("/events.parquet") for f in df.inputFiles())
    con = duckdb.connect()
    con.execute(f"CREATE VIEW events AS SELECT * FROM '{sf}/events.parquet'")
    key = lambda r: tuple((v is not None, v) for v in r)
    assert sorted(map(tuple, df.collect()), key=key) == sorted(con.execute(catalog.ORACLES[name]).fetchall(), key=key)


def test_counted_leaves_follow_the_rows():
    """Eight as ever for small inputs; none beyond a task's worth for large ones."""
    assert catalog._counted_leaves(1500) == catalog._counted_leaves(400_000) == 8
    assert catalog._counted_leaves(9_000_000) * partition.ROWS_PER_LEAF >= 9_000_000


def test_spans_by_brute_force_and_a_small_join_condition(spark):
    """Equal, opposite and zero velocities against every tick; the instants stay out of the join's condition."""
    from tickjoin.operators import all_events

    rows = [(i, float(i * 7 % 23), float(i * 5 % 19), float(i % 5 - 2), float(i % 3 - 1)) for i in range(40)]
    p = spark.createDataFrame(rows, "id long, x double, y double, vx double, vy double")
    df = all_events._spans(p, p.where("id % 2 = 0"), Rect(3.0, 2.0), 4, 9, 1)
    got = {(r.qid, r.pid, t) for r in df.collect() for t in range(r.enter, r.leave + 1)}
    at = lambda r, t: (r[1] + r[3] * (t - 4), r[2] + r[4] * (t - 4))
    near = lambda q, r, t: abs(at(q, t)[0] - at(r, t)[0]) <= 3 and abs(at(q, t)[1] - at(r, t)[1]) <= 2
    assert got == {(q[0], r[0], t) for q in rows if q[0] % 2 == 0 for r in rows for t in range(4, 10) if near(q, r, t)}
    plan = df._jdf.queryExecution().optimizedPlan().toString()
    assert not [line for line in plan.splitlines() if "Join " in line and "CEIL" in line.upper()]


@pytest.mark.parametrize("kind", ["moving_tree", "dual_tree"])
def test_ticks_release_superseded_state(spark, sf, kind):
    """What a later tick replaced is removed before the join, and the trace holds each object once a tick."""
    from tickjoin import session

    catalog.uni_trace(spark, sf)
    before = session.mark()
    assert digest(catalog._moved(kind, spark, sf)) == (12930, 307191193)
    written = session._written[before:]
    assert written.count("") > len(written) // 2


def test_copies_meet_once_and_their_pairs_pack(spark, tmp_path):
    copies = spark.range(40).crossJoin(points(spark, [(i, float(i % 7), i / 3) for i in range(60)]).withColumnRenamed("id", "base"))
    p = copies.select((F.col("id") * 1000 + F.col("base")).alias("id"), "x", "y").unionByName(points(spark, [(None, 3.0, 9.0), (None, 3.0, 9.0), (7777777, None, 1.0), (7777778, float("nan"), 1.0)]))
    box = Rect(1.0, 5.0)
    got = keyed.grid_classes(p, box.over(p), wide=2.0, tall=10.0)
    got.write.parquet(str(tmp_path / "pairs"))
    n = got.count()
    assert n > 200_000 and n == keyed.brute(p, box.over(p)).count()
    assert digest(got.na.fill(-1)) == digest(keyed.brute(p, box.over(p)).na.fill(-1))
    assert sum(f.stat().st_size for f in (tmp_path / "pairs").glob("*.parquet")) < 0.5 * n
    assert keyed.classes(p.where("id is not null and x is not null and not isnan(x)"), "id", ("x", "y"), "pids").count() == 60


def test_brute_makes_no_row_of_a_pair_that_fails(spark, sf):
    u, q = catalog.uni(spark, sf), catalog.uni_queries(spark, sf)
    found = keyed.brute(u.objects, q)
    assert digest(found) == TICK0
    assert "NestedLoop" not in (plan := found._jdf.queryExecution().executedPlan().toString()) and "Cartesian" not in plan
    odd = spark.createDataFrame([(1, None, 1.0, 0.0, 1.0), (2, 0.0, float("nan"), 0.0, 1.0), (3, 0.1, 0.1, 0.0, 1.0)], "qid long, xlo double, xhi double, ylo double, yhi double")
    some = points(spark, [(1, 0.1, 0.5), (None, 0.1, 1.0), (3, 0.1 + 1e-16, 0.5), (4, 0.10000001, 0.5)])
    assert sorted((r.qid, r.pid or 0) for r in keyed.brute(some, odd).collect()) == [(2, 0), (2, 1), (2, 3), (2, 4), (3, 0), (3, 1)]


def test_candidates_of_single_quadrants_and_leaves_are_no_rows(spark):
    """The plan must group parts in Arrow; boxes across the middle, points of one spot and empty sides included."""
    p = spark.range(4000).select("id", ((F.col("id") * 37) % 1024).cast("double").alias("x"), ((F.col("id") * 91) % 1024).cast("double").alias("y"), ((F.col("id") % 7) - 3).cast("double").alias("vx"), ((F.col("id") % 5) - 2).cast("double").alias("vy"))
    p = p.unionByName(spark.range(5000, 5400).select("id", *[F.lit(v).alias(c) for c, v in (("x", 512.0), ("y", 512.0), ("vx", 1.0), ("vy", 0.0))]))
    q = square(40).over(p.where("id % 3 = 0"))
    for n in (1 << 16, 300):
        keyed.CURVE_POINTS, before = n, keyed.CURVE_POINTS
        try:
            single = keyed.zcurve(p, q, space=(0, 0, 1024.0), split="single")
            assert "InArrow" in single._jdf.queryExecution().executedPlan().toString()
            assert digest(single) == digest(keyed.brute(p, q))
        finally:
            keyed.CURVE_POINTS = before
    late = p.withColumn("x", F.col("x") + 10 * F.col("vx")).withColumn("y", F.col("y") + 10 * F.col("vy"))
    for join, tree in ((moving.join_tree, moving.open_tree(p, 0)), (moving.join_dual, moving.open_dual(p, 0, space=(0.0, 1024.0, 0.0), top_speed=5.0))):
        found = join(tree, q, 10)
        assert "InArrow" in found._jdf.queryExecution().executedPlan().toString()
        assert digest(found) == digest(keyed.brute(late, q))
        assert join(tree, q.where("false"), 10).count() == 0


def test_event_queue_counts_spans_that_are_never_stored(spark, sf):
    """What the state stores is objects and updates, fewer rows than spans; the queue holds the events of all spans."""
    from tickjoin import session

    u, (_, ups) = catalog.uni(spark, sf), catalog.uni_trace(spark, sf)
    before = session.mark()
    s = all_events.open_events(u.objects, F.col("id") % 2 == 0, u.window)
    for up in ups[:3]:
        s = all_events.step_events(s, up.where("kind = 'velocity'"), up.where("kind = 'position'"))
    written = sum(spark.read.parquet(p).count() for p in session._written[before:] if p)
    assert written == 1500 + sum(up.count() for up in ups[:3])
    queue = sorted(map(tuple, all_events.queued(s).collect()))
    assert written * 10 < sum(n for _, _, n in queue)
    assert queue == sorted(map(tuple, all_events.events(s).groupBy("fire_tick", "sign").count().collect()))


EVENT_OBJECTS = [(i, float(i * 7 % 31), float(i * 5 % 29), float(i % 5 - 2), float(i % 3 - 1)) for i in range(60)] + [(60, None, 1.0, 1.0, 0.0), (61, 3.0, 4.0, None, None)]


def _told(t):
    """Updates of a step, as (fresh, late): turns, jumps, inserts, deletes, an unknown id, a null field."""
    turns = [(t, 0, "velocity", i, None, None, float((i + t) % 4 - 2), float((i * t) % 3 - 1)) for i in range(t, 60, 3)] + [(t, 0, "velocity", 999, 1.0, 1.0, 1.0, 1.0)]
    born = [(t, 1, "insert", 100 + t, 5.0, 6.0, 1.0, -1.0), (t, 2, "insert", 7, 9.0, 9.0, 0.0, 0.0)]
    late = [(t + 1, 1, "position", i, float(i % 20), None, None, None) for i in range(t, 60, 11)] + [(t + 1, 2, "delete", 20 + t, None, None, None, None)] + ([(t + 1, 2, "insert", 21, 4.0, 4.0, 0.0, 1.0)] if t == 3 else [])
    return turns + born, late


def _event_states(spark, steps, cycle):
    from tickjoin.model import UPDATE

    rows = lambda r: spark.createDataFrame(r, UPDATE)
    o = spark.createDataFrame(EVENT_OBJECTS, "id long, x double, y double, vx double, vy double")
    out = [all_events.open_events(o, F.col("id") % 2 == 0, Rect(3.0, 2.0), 0, cycle=cycle)]
    for t in range(steps):
        out.append(all_events.step_events(out[-1], *map(rows, _told(t))))
    return out


def _event_pairs(steps):
    """Pairs after each step, tick by tick."""
    now = {r[0]: [*r[1:], r[0] % 2 == 0] for r in EVENT_OBJECTS}

    def tell(ups):
        last = {}
        for u in sorted(ups, key=lambda u: u[:2]):
            last[u[3]] = u
        for i, u in last.items():
            if u[2] == "delete":
                now.pop(i, None)
            elif i in now or u[2] == "insert":
                old = now.get(i, [None] * 4 + [False])
                now[i] = [*(b if a is None else a for a, b in zip(u[4:], old[:4], strict=True)), old[4]]

    out = []
    for t in range(steps + 1):
        there = [(i, *v) for i, v in now.items() if v[0] is not None]
        out.append({(q[0], p[0]) for q in there if q[5] for p in there if abs(q[1] - p[1]) <= 3 and abs(q[2] - p[2]) <= 2})
        fresh, late = _told(t)
        tell(fresh)
        for v in now.values():
            v[:2] = [c if c is None else c + (d or 0.0) for c, d in zip(v[:2], v[2:4], strict=True)]
        tell(late)
    return out


@pytest.mark.parametrize("cycle", [3, 20])
def test_all_events_result_over_cycles_inserts_and_deletes(spark, cycle):
    """The result is read without a join or exchange of stored spans, at every tick the pairs of a plain loop."""
    for s, want in zip(_event_states(spark, 5, cycle), _event_pairs(5), strict=True):
        found = all_events.result(s)
        assert sorted(map(tuple, found.collect())) == sorted(want)
    assert "spans-" not in str([f for frame in s.frames() for f in frame.inputFiles()])


def test_event_deltas_are_net(spark):
    """Pairs cut and renewed at once leave no delta, whether within a region or across."""
    states, want = _event_states(spark, 5, 20), _event_pairs(5)
    for t in (1, 4, 5):
        got = sorted(map(tuple, all_events.deltas(states[t], t).collect()))
        assert got == sorted([(*p, 1) for p in want[t] - want[t - 1]] + [(*p, -1) for p in want[t - 1] - want[t]])
        assert all_events.changes(states[t], t).count() < all_events.events(states[t]).where(F.col("fire_tick") == t).count() or t == 1


def test_continuous_result_needs_no_exchange_of_pairs(spark):
    """Events keep up each region's own pairs; cut and renewed pairs, turns across regions and deletes included."""
    states, want = _event_states(spark, 5, 20), _event_pairs(5)
    for t in (1, 3, 5):
        assert sorted(map(tuple, all_events.continued(states[t], t).collect())) == sorted(want[t])
    kept = sinks.ContinuousResult(all_events.result(states[4])).apply(all_events.deltas(states[5], 5))
    assert sorted(map(tuple, kept.pairs.collect())) == sorted(want[5])
    plan = all_events.continued(states[5], 5)._jdf.queryExecution().optimizedPlan().toString()
    assert "Aggregate" not in plan and "Join" not in plan


def test_brute_tests_only_pairs_of_leaves_that_meet(spark, monkeypatch):
    """Work follows the points and not their square; wide, odd and many equal rows lose nothing and come once."""
    p = spark.range(6000).select("id", ((F.col("id") * 37) % 1024).cast("double").alias("x"), ((F.col("id") * 91) % 1009).cast("double").alias("y"))
    p = p.unionByName(spark.range(6000, 6800).select("id", F.lit(512.0).alias("x"), F.lit(512.0).alias("y")))
    odd = [(-1, float("-inf"), float("inf"), 500.0, float("nan")), (-2, None, 1.0, 0.0, 1.0), (-3, float("nan"), 9.0, 0.0, 9.0), (-4, 512.0, 512.0, 512.0, 512.0)]
    q = square(20).over(p.where("id % 2 = 0 and id < 6000")).unionByName(spark.createDataFrame(odd, "qid long, xlo double, xhi double, ylo double, yhi double"))
    monkeypatch.setattr(keyed, "LEAF_POINTS", 1 << 15)
    monkeypatch.setattr(keyed, "TILE_POINTS", 1 << 20)
    assert keyed.brute_tiles(p, q)[2] == 1
    want = sorted(map(tuple, keyed.brute(p, q).collect()))
    for name, most in (("LEAF_POINTS", 100), ("TILE_POINTS", 300), ("TILE_BOXES", 50)):
        monkeypatch.setattr(keyed, name, most)
    tiles, boxes, parts = keyed.brute_tiles(p, q)
    tests = tiles.groupBy("part").count().join(boxes.groupBy("part").agg(F.count(F.lit(1)).alias("m")), "part").agg(F.sum(F.col("count") * F.col("m"))).first()[0]
    assert parts >= 68 and tests < 6800 * 3000 / 20
    assert sorted(map(tuple, keyed.brute(p, q).collect())) == want
