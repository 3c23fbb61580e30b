"""Worked examples, invariants and twins of the reference methods."""

import math
from datetime import datetime

import numpy as np
import pytest
from pyspark.sql import functions as F

from edgeloom.functions import geometry as g
from edgeloom.functions.text import has_token
from edgeloom.operators import integration
from edgeloom.operators.bundling import full, incremental, small, tree
from edgeloom.operators.bundling.compat import ENDS, compatible_pairs
from edgeloom.operators.clustering import bulk, common, fold, grid, state
from edgeloom.operators.request import Request, RhythmSlicer, assign_batches, fixed_slices, rhythm_slices, run_request
from edgeloom.plans import measures as ms
from edgeloom.plans import queries as q
from edgeloom.plans.session import Config, ProgressiveSession
from edgeloom.sources import networks, store
from edgeloom.streaming import batches

EDGE = "edge_id long, from_id long, to_id long, x1 double, y1 double, x2 double, y2 double, t timestamp_ntz, text string"


def edges_of(spark, rows, t=datetime(2020, 8, 1)):
    return spark.createDataFrame([(i, 0, 0, *map(float, e), t, "") for i, e in rows], EDGE)


@pytest.fixture(scope="module")
def red(spark):
    return q._trade(spark, "/root/testdata/sf0.001", Request(("red",))).cache()


# --- requests and slices -------------------------------------------------------------------------------


def test_worked_request(spark):
    rows = [(1, 0, 0, -122.4, 37.8, -74.0, 40.7, datetime(2020, 8, 3), "stay home please"), (2, 0, 0, -118.2, 36.6, -80.2, 40.0, datetime(2020, 8, 15), "Home, again"), (3, 0, 0, -100.0, 44.9, -71.0, 42.3, datetime(2020, 8, 19), "at home")]
    e = spark.createDataFrame(rows, EDGE)
    box = (-124.4, 36.5, -70.1, 45.0)
    r = Request(("home",), t_lo=datetime(2020, 8, 1), t_hi=datetime(2020, 8, 21), box=box)
    assert {x.edge_id for x in run_request(e, r).collect()} == {1, 2, 3}
    mini = Request(("home",), t_lo=datetime(2020, 8, 1), t_hi=datetime(2020, 8, 6), box=box)
    assert [x.edge_id for x in run_request(e, mini).collect()] == [1]


def test_tokens_are_words(spark):
    df = spark.createDataFrame([("redder bolt",), ("Red-bolt",), (None,), ("",)], "text string")
    assert [r[0] for r in df.select(has_token(F.col("text"), "red")).collect()] == [False, True, False, False]
    assert [r[0] for r in df.select(has_token(F.col("text"), ["red", "bolt"], "any")).collect()] == [True, True, False, False]


@pytest.mark.parametrize("width", ["5 days", "1 month", "90 days"])
def test_slices_partition(spark, width):
    lo, hi = datetime(1995, 1, 1), datetime(1996, 1, 1)
    s = fixed_slices(spark, lo, hi, width).orderBy("batch_no").collect()
    assert s[0].lo == lo and s[-1].hi == hi and all(a.hi == b.lo for a, b in zip(s, s[1:]))


def test_rhythm_slices_cover_and_follow_the_rhythm(spark, red):
    slicer = RhythmSlicer(q.T0, q.T1, rhythm=60.0, w0=20 * 86400)
    got = list(rhythm_slices(red, Request(), slicer))
    assert got[0][1] == q.T0 and got[-1][2] == q.T1 and sum(c for *_, c in got) == red.count()
    assert 30 < np.median([c for *_, c in got[2:-1]]) < 120


# --- clustering ----------------------------------------------------------------------------------------


def test_edge_aware_prefers_a_joined_pair(spark):
    levels = common.levels_table(spark, {1: 4.0})
    at = [(1, 0.0, 0.0), (3, 0.0, 3.0), (2, 10.0, 0.0), (4, 10.0, 3.0)]
    clusters = spark.createDataFrame([(1, c, x, y, 1, 1, 0) for c, x, y in at], common.CLUSTER)
    links = spark.createDataFrame([(1, 3, 4, 1, 1, 0, 1)], common.SUPER_EDGE)
    e = edges_of(spark, [(9, (0, 1, 10, 1))])
    assert [(r.c_l, r.c_r) for r in bulk.nearest_round(e, clusters, levels).collect()] == [(1, 2)]
    for match in ("all_pairs", "cell_pair"):
        assert [(r.c_l, r.c_r, r.how) for r in bulk.edge_aware_round(e, clusters, links, levels, match).collect()] == [(3, 4, "matched")]
    far = spark.createDataFrame([(1, c, x, 30.0 if c == 4 else y, 1, 1, 0) for c, x, y in at], common.CLUSTER)
    assert [r.how for r in bulk.edge_aware_round(e, far, links, levels).collect()] == ["nearest"]


@pytest.mark.parametrize("rule", ["nearest", "edge_aware"])
def test_bulk_round_equals_frozen_fold(spark, red, rule):
    levels = common.levels_table(spark, {4: 4.0, 6: 1.0})
    e = red.drop("t")
    empty = common.empty_state(spark)
    got = bulk.nearest_round(e, empty[0], levels) if rule == "nearest" else bulk.edge_aware_round(e, *empty, levels)
    want = fold.fold_edges(e, levels, rule, freeze=True)
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect()))


def test_fold_in_batches_equals_one_fold(spark, red):
    levels = common.levels_table(spark, {5: 2.0})
    whole = fold.fold_edges(red, levels)
    clusters, links = common.empty_state(spark)
    parts = []
    for lo, hi in ((q.T0, q.SPLIT), (q.SPLIT, q.T1)):
        b = red.filter(q.slice_predicate("t", lo, hi))
        a = fold.fold_batch(b, clusters, links, levels).cache()
        parts += map(tuple, a.collect())
        clusters = state.apply_cluster_deltas(clusters, state.cluster_deltas(a, b)).cache()
        links = state.apply_super_edge_deltas(links, state.fold_super_edges(a).select(*links.columns)).cache()
    assert sorted(parts) == sorted(map(tuple, whole.collect()))


def test_conservation_and_inverse(spark, red):
    levels = common.levels_table(spark, {4: 4.0, 5: 2.0})
    a, clusters, links = bulk.cluster_batch(red, *common.empty_state(spark), levels)
    n = red.count()
    how = {(r.level, r.how): r["count"] for r in a.groupBy("level", "how").count().collect()}
    for z in (4, 5):
        short, absorbed = how.get((z, "short"), 0), how.get((z, "absorbed"), 0)
        assert clusters.filter(F.col("level") == z).agg(F.sum("n")).first()[0] == 2 * n - short
        assert links.filter(F.col("level") == z).agg(F.sum("w")).first()[0] + short + absorbed == n
    deltas = state.cluster_deltas(a, red)
    minus = deltas.select("level", "cluster_id", *[(-F.col(c)).alias(c) for c in ("sx", "sy", "n", "n_from", "n_to")])
    assert state.apply_cluster_deltas(clusters, minus).isEmpty()


def test_edge_aware_has_fewer_super_edges(spark):
    e = q._trade(spark, "/root/testdata/sf0.01").cache()
    levels = common.levels_table(spark, common.planar_levels(4, 6))
    count = lambda rule: {r.level: r.n for r in state.fold_super_edges(fold.fold_edges(e, levels, rule)).groupBy("level").agg(F.count(F.lit(1)).alias("n")).collect()}
    near, aware = count("nearest"), count("edge_aware")
    assert all(aware[z] < near[z] for z in (4, 5, 6)) and aware[4] < 0.85 * near[4]


def test_degenerate_batches(spark):
    levels = common.levels_table(spark, {5: 2.0})
    empty = common.empty_state(spark)
    assert bulk.edge_aware_round(edges_of(spark, []), *empty, levels).isEmpty()
    e = edges_of(spark, [(1, (0, 0, 0, 0)), (2, (0, 0, 2, 0)), (3, (5, 5, 20, 20)), (4, (5, 5, 20, 20))])
    a = {r.edge_id: r for r in bulk.edge_aware_round(e, *empty, levels).collect()}
    assert a[1].how == a[2].how == "short" and (a[3].c_l, a[3].c_r) == (a[4].c_l, a[4].c_r) and a[4].how == "matched"
    assert grid.collapse_pairs(e, 0.25).agg(F.sum("raw")).first()[0] == 4


# --- compatibility and bundling ------------------------------------------------------------------------


def ce(spark, p, r):
    row = spark.range(1).select(g.compat(tuple(map(F.lit, map(float, p))), tuple(map(F.lit, map(float, r)))).alias("c")).first()
    return row.c


def test_compatibility_values(spark):
    assert ce(spark, (0, 0, 4, 0), (0, 0, 4, 0)) == pytest.approx(1)
    assert ce(spark, (0, 0, 4, 0), (2, -2, 2, 2)) == 0
    assert ce(spark, (0, 0, 4, 0), (0, 2, 4, 2)) == pytest.approx(4 / 6)
    assert ce(spark, (0, 0, 4, 0), (6, 0, 10, 0)) == 0
    assert ce(spark, (0, 0, 4, 0), (1, 1, 1, 1)) == 0


def test_array_and_column_compatibility_agree(spark):
    rng = np.random.default_rng(3)
    a, b = rng.random(4) * 10, rng.random((30, 4)) * 10
    df = spark.createDataFrame([tuple(map(float, [*a, *x])) for x in b], [f"v{i}" for i in range(8)])
    got = [r[0] for r in df.select(g.compat(("v0", "v1", "v2", "v3"), ("v4", "v5", "v6", "v7"))).collect()]
    assert np.allclose(got, small.compat(a, b))


@pytest.mark.parametrize("delta", [0.5, 0.6, 0.8])
def test_blocking_loses_no_pair(spark, delta):
    rng = np.random.default_rng(5)
    p = rng.random((150, 2)) * 20
    e = np.concatenate([p, p + rng.normal(size=(150, 2)) * rng.choice([1, 4, 15], (150, 1))], 1)
    df = spark.createDataFrame([(i, *map(float, x)) for i, x in enumerate(e)], "id long, x1 double, y1 double, x2 double, y2 double")
    keys = lambda d: sorted((r.a, r.b) for r in d.collect())
    assert keys(compatible_pairs(df, delta)) == keys(compatible_pairs(df, delta, block=False))
    first, second = df.filter("id < 75"), df.filter("id >= 75")
    assert keys(compatible_pairs(first, delta, others=second)) == keys(compatible_pairs(first, delta, block=False, others=second))


def test_lone_edges_stay_straight_and_ends_are_fixed(spark):
    e = spark.createDataFrame([(1, 0.0, 0.0, 8.0, 0.0), (2, 0.0, 1.0, 8.0, 1.0), (3, 100.0, 0.0, 100.0, 9.0)], "id long, x1 double, y1 double, x2 double, y2 double")
    c = {r.id: [(p.x, p.y) for p in r.pts] for r in full.bundle_full(e, m=4, iters=3).collect()}
    assert c[3] == [(100.0, 9 * i / 4) for i in range(5)]
    assert c[1][0] == (0, 0) and c[1][4] == (8, 0) and c[1][2][1] > 0 and c[2][2][1] < 1


def test_native_and_arrow_curves_agree(spark):
    rows = spark.createDataFrame([(i, 0.0, float(i), 8.0, float(i), 0.0, 3.0, 8.0, 3.0, 2 + i) for i in range(6)], "id long, x1 double, y1 double, x2 double, y2 double, p_x1 double, p_y1 double, p_x2 double, p_y2 double, pw long")
    for clamp in ("proxy", "none"):
        a = {r.id: [(p.x, p.y) for p in r.pts] for r in incremental.with_curves(rows, m=6, iters=7, clamp=clamp).collect()}
        b = {r.id: [(p.x, p.y) for p in r.pts] for r in incremental.curves_in_batches(rows, m=6, iters=7, clamp=clamp).collect()}
        assert all(np.allclose(a[i], b[i]) for i in a) and np.allclose(a[3], [(8 * k / 6, 3.0) for k in range(7)])


def _tree_rows(t):
    return {r.node_id: r for r in t.collect()}


def check_tree(t, leaves):
    rows = _tree_rows(t)
    assert {i for i, r in rows.items() if r.kind == "leaf"} == leaves
    below = {}
    for i, r in rows.items():
        assert r.path[0] == 0 and r.path[-1] == i and r.depth == len(r.path) - 1
        if r.parent_id is not None:
            assert rows[r.parent_id].kind != "leaf" and rows[r.parent_id].path == r.path[:-1]
            below[r.parent_id] = np.add(below.get(r.parent_id, 0), [r.sx1, r.sy1, r.sx2, r.sy2, r.w])
    for i, s in below.items():
        assert np.allclose(s, [rows[i][c] for c in tree.SUMS])


@pytest.fixture(scope="module")
def some(spark):
    return q._few(spark, "/root/testdata/sf0.001").cache()


def test_tree_average(spark):
    e = spark.createDataFrame([(5, 1, 0.0, 0.0, 4.0, 0.0, 1), (5, 2, 0.0, 1.0, 4.0, 1.0, 3)], "level int, id long, x1 double, y1 double, x2 double, y2 double, w long")
    top = next(r for r in tree.node_edges(tree.build_tree(e).filter("kind = 'inner'")).collect())
    assert (top.x1, top.y1, top.x2, top.y2) == (0, 0.75, 4, 0.75)
    opposed = spark.createDataFrame([(5, 1, 0.0, 0.0, 4.0, 0.0), (5, 2, 4.0, 0.5, 0.0, 0.5)], "level int, id long, x1 double, y1 double, x2 double, y2 double")
    top = tree.node_edges(tree.build_tree(opposed).filter("kind = 'inner'")).first()
    assert abs(top.x2 - top.x1) == 4


def test_tree_builds_agree_and_tops_are_incompatible(spark, some):
    a, b = tree.build_tree(some), tree.build_fold(some)
    plain = lambda t: sorted((r.node_id, r.parent_id or 0, r.kind, r.w) for r in t.collect())
    assert plain(a) == plain(b)
    check_tree(b, {r.id for r in some.collect()})
    inner = a.filter("depth = 1 AND kind = 'inner'")
    assert compatible_pairs(tree.node_edges(inner), 0.6, by=("level",)).isEmpty()


@pytest.mark.parametrize("mode", ["bulk", "fold"])
def test_tree_insert_delete(spark, some, mode):
    ids = sorted(r.id for r in some.collect())
    early, late = set(ids[: len(ids) // 2]), set(ids[len(ids) // 2 :])
    first, second = some.filter(F.col("id").isin(*early)), some.filter(F.col("id").isin(*late))
    t0 = tree.build_fold(first)
    t1 = tree.insert_edges(t0, second, mode=mode)
    check_tree(t1, early | late)
    back = _tree_rows(tree.delete_edges(t1, second))
    assert {i for i, r in back.items() if r.kind == "leaf"} == early
    assert np.allclose([back[0][c] for c in tree.SUMS], [_tree_rows(t0)[0][c] for c in tree.SUMS])
    check_tree(tree.insert_edges(tree.empty_tree(spark), second, mode=mode), late)
    small_tree, merged = tree.compact_tree(t1, 50)
    check_tree(small_tree, (early | late) - {r.id for r in merged.collect()})
    assert small_tree.count() <= 50 and small_tree.filter("kind = 'leaf'").agg(F.sum("w")).first()[0] == len(ids)
    assert tree.compact_tree(t1, 3)[0].count() == 3


# --- integration ---------------------------------------------------------------------------------------


def test_shift_redraws_layers(spark):
    levels = common.levels_table(spark, {1: 4.0})
    before = spark.createDataFrame([(1, 1, 0.0, 0.0, 1, 1, 0), (1, 2, 20.0, 0.0, 1, 0, 1)], common.CLUSTER)
    after = spark.createDataFrame([(1, 1, 2.0, 0.0, 2, 2, 0), (1, 2, 20.0, 0.0, 1, 0, 1)], common.CLUSTER)
    links = spark.createDataFrame([(1, 1, 2, 1, 1, 0, 1)], common.SUPER_EDGE)
    drawn = integration.drawn_at_centres(links, before)
    hit = integration.affected_eager(drawn, integration.moved_clusters(before, after))
    assert hit.count() == 1
    ops = {(r.layer, r.op) for r in integration.layer_ops(hit, 2, "layers", drawn).collect()}
    assert ops == {(1, "hide"), (1, "redraw"), (2, "draw")}
    assert integration.affected_relaxed(drawn, after, levels).isEmpty()
    assert integration.affected_relaxed(drawn, after, levels.withColumn("rho", F.lit(0.5))).count() == 1


def test_box_crossing(spark):
    rows = [(1, -5.0, 0.5, 5.0, 0.5), (2, -5.0, 3.0, 5.0, 3.0), (3, 0.5, 0.5, 9.0, 9.0), (4, 0.5, -4.0, 0.5, 9.0), (5, -1.0, 1.5, 1.5, -1.0), (6, 2.0, -1.0, 2.0, 5.0)]
    df = spark.createDataFrame(rows, "id int, x1 double, y1 double, x2 double, y2 double")
    assert {r.id for r in df.filter(g.crosses_box("x1", "y1", "x2", "y2", (0.0, 0.0, 1.0, 1.0))).collect()} == {1, 3, 4, 5}


@pytest.mark.parametrize("config", [Config(levels={5: 2.0}, iters=2, m=4), Config(levels={5: 2.0}, iters=2, m=4, engine="bulk", update="relaxed"), Config("nearest", "full", levels={5: 2.0}, iters=1, m=4, render="scratch"), Config("nearest", "full", levels={5: 2.0}, iters=1, m=4, engine="bulk")])
def test_sessions(spark, red, config):
    slices = [(datetime(1995, 1, 1), datetime(1998, 1, 1)), (datetime(1998, 1, 1), datetime(2001, 9, 1)), (datetime(2001, 9, 1), datetime(2002, 1, 1))]
    session, results = ProgressiveSession(spark, config), []
    for r in session.run(red, Request(), slices, limit_batches=2):
        results.append(r)
    assert [r.batch_no for r in results] == [1, 2]
    placed = results[-1].clusters.agg(F.sum("n")).first()[0]
    assert red.count() < placed <= 2 * red.count()
    assert results[0].curves.count() == results[0].super_edges.count() > 0
    assert results[1].ops.filter("op = 'draw'").count() == 1
    if config.bundler == "tree":
        check_tree(results[-1].tree, {r.id for r in results[-1].drawn.collect()})
    m = session.measures()
    assert ms.first_result(m).first().batches == 2 and ms.total_time(m).count() >= 4
    session.stop()
    assert list(session.run(red, Request(), slices)) == []


def test_stream_equals_batches(spark, red, tmp_path):
    path = str(tmp_path / "in")
    for lo, hi in ((q.T0, q.SPLIT), (q.SPLIT, q.T1)):
        red.filter(q.slice_predicate("t", lo, hi)).coalesce(1).write.mode("append").parquet(path)
    a = ProgressiveSession(spark, Config(levels={5: 2.0}, bundler="none", m=2))
    out = batches.run_session(batches.read_slices(spark, path, red.schema), a, str(tmp_path / "cp"))
    b = ProgressiveSession(spark, Config(levels={5: 2.0}, bundler="none", m=2))
    want = list(b.run(red, Request(), [(q.T0, q.SPLIT), (q.SPLIT, q.T1)]))
    rows = lambda s: sorted((r.c_lo, r.c_hi, r.w) for r in s.collect())
    assert len(out) == 2 and rows(out[-1].super_edges) == rows(want[-1].super_edges)
    assert batches.run_session(batches.read_slices(spark, path, red.schema), a, str(tmp_path / "cp")) == []


# --- sources and plans ---------------------------------------------------------------------------------


def test_fixture_checks(spark):
    e = networks.trade_edges(spark, "/root/testdata/sf0.01")
    s = e.agg(F.count(F.lit(1)), F.countDistinct("edge_id"), F.sum("x1"), F.sum("y1"), F.sum("x2"), F.sum("y2")).first()
    assert tuple(s) == (60000, 60000, -5699381.162109375, 2168499.8041992188, -5567825.6103515625, 2124284.583984375)
    assert networks.event_edges(spark, "/root/testdata/sf0.01").count() == 9900
    assert networks.reply_edges(spark, "/root/testdata/sf0.01").count() == 436
    assert networks.neighbour_edges(spark, "/root/testdata/sf0.01").agg(F.sum(F.col("from_id") * 7 + F.col("to_id") * 13 * F.pmod("edge_id", F.lit(4)))).first()[0] == 12379578


def test_store_and_formats(spark, red, tmp_path):
    store.write_network(red.withColumn("text", F.lit("red")), str(tmp_path / "n"), unit="month")
    back = store.read_network(spark, str(tmp_path / "n"))
    day = back.filter("slice_day = DATE'1996-03-01'")
    assert back.count() == red.count() and "PartitionFilters: [isnotnull(slice_day" in day._jdf.queryExecution().toString()
    for kind in ("csv", "json", "orc"):
        red.select("edge_id", "x1").write.format(kind).save(str(tmp_path / kind))
        assert store.read_edges(spark, str(tmp_path / kind), kind, "edge_id long, x1 double").agg(F.sum("edge_id")).first() == red.agg(F.sum("edge_id")).first()


def test_plans(spark):
    e = spark.read.parquet("/root/testdata/sf0.01/events.parquet").filter("user_id BETWEEN 10 AND 20").select("event_id")
    assert "PushedFilters: [IsNotNull(user_id)" in e._jdf.queryExecution().toString()
    levels = common.levels_table(spark, {5: 2.0})
    first, second = q._halves(spark, "/root/testdata/sf0.001")
    clusters, links = grid.grid_state(first, levels)
    _, long_edges = common.split_short(common.expand_levels(second, levels))
    plan = bulk.match_cell_pairs(long_edges, links, clusters, levels)._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" not in plan and "Python" not in plan and "Pandas" not in plan


def test_mercator(spark):
    x, y = g.to_mercator(F.lit(0.0), F.lit(0.0))
    assert tuple(spark.range(1).select(x, y).first()) == (0.5, 0.5)
    assert g.radius_for_zoom(3) == 40 / (256 * 8) and g.least_length_ratio(0.6) == pytest.approx(0.3654, abs=1e-4)
    assert math.isclose(g.least_length_ratio(0.8), 0.6404, abs_tol=1e-4)
