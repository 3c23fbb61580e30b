"""Sessions: the two engines agree, state survives a restart, slices keep a rhythm, tree options hold."""

from datetime import datetime

import numpy as np
import pytest
from pyspark.sql import functions as F

from edgeloom.operators.bundling import small
from edgeloom.operators.integration import super_edge_id
from edgeloom.operators.request import Request, RhythmSlicer
from edgeloom.plans import level_step
from edgeloom.plans import queries as q
from edgeloom.plans.session import Config, ProgressiveSession
from edgeloom.storage import materialize
from edgeloom.streaming import batches

SLICES = [(q.T0, datetime(1997, 1, 1)), (datetime(1997, 1, 1), datetime(1999, 1, 1)), (datetime(1999, 1, 1), q.T1)]
LEVELS = {4: 4.0, 5: 2.0}


@pytest.fixture(scope="module")
def red(spark):
    return materialize(q._trade(spark, "/root/testdata/sf0.001", Request(("red",))), "red")


def plain(df):
    return sorted(tuple(round(x, 6) if isinstance(x, float) else x for x in r) for r in df.collect())


def frames(r):
    curves = r.curves.select("level", "id", F.posexplode("pts").alias("i", "p")).select("level", "id", "i", F.round("p.x", 5), F.round("p.y", 5))
    return [plain(r.clusters), plain(r.super_edges), plain(curves), plain(r.ops), plain(r.drawn.select("level", "c_lo", "c_hi", "id", "batch_no", "x1", "y1"))]


@pytest.mark.parametrize("how", [("nearest", "full", "eager"), ("edge_aware", "none", "relaxed")])
def test_engines_agree_with_frozen_centres(spark, red, how):
    clusterer, bundler, update = how
    results = []
    for engine in ("fold", "bulk"):
        config = Config(clusterer, bundler, LEVELS, engine=engine, freeze=True, update=update, m=3, iters=2)
        results.append([frames(r) for r in ProgressiveSession(spark, config).run(red, Request(), SLICES[:2])])
    assert results[0] == results[1]


def test_first_trees_agree(spark, red):
    """The first batch's tree is the same in both engines; later batches differ by design (one by one, or all at once)."""
    trees = [next(ProgressiveSession(spark, Config(levels=LEVELS, engine=e, freeze=True, m=3, iters=2)).run(red, Request(), SLICES[:1])) for e in ("fold", "bulk")]
    rows = [sorted((r.level, r.node_id, r.parent_id or 0, r.kind, r.w) for r in t.tree.collect()) for t in trees]
    assert rows[0] == rows[1]
    assert frames(trees[0]) == frames(trees[1])


@pytest.mark.parametrize("engine", ["fold", "bulk"])
def test_state_survives_a_restart(spark, red, engine, tmp_path):
    config = Config(levels={5: 2.0}, bundler="tree" if engine == "fold" else "none", engine=engine, m=3, iters=2)
    whole = list(ProgressiveSession(spark, config).run(red, Request(), SLICES))[-1]
    root = str(tmp_path / "session")
    list(ProgressiveSession(spark, config, root=root).run(red, Request(), SLICES, limit_batches=2))
    again = ProgressiveSession(spark, config, root=root)
    assert again.batch_no == 2
    assert frames(list(again.run(red, Request(), SLICES))[-1]) == frames(whole)
    with pytest.raises(ValueError):
        ProgressiveSession(spark, Config(levels={4: 4.0}, engine=engine), root=root)


def test_stream_goes_on_after_it_was_killed(spark, red, tmp_path):
    path, cp, root = (str(tmp_path / n) for n in ("in", "cp", "session"))
    for lo, hi in SLICES:
        red.filter(q.slice_predicate("t", lo, hi)).coalesce(1).write.mode("append").parquet(path)
    config = Config(levels={5: 2.0}, m=3, iters=2)

    class Dies(ProgressiveSession):
        def simplify_batch(self, batch, number=None):
            if number == 3:
                raise RuntimeError("lost")
            return super().simplify_batch(batch, number)

    with pytest.raises(Exception):
        batches.run_session(batches.read_slices(spark, path, red.schema), Dies(spark, config, root=root), cp)
    rest = batches.run_session(batches.read_slices(spark, path, red.schema), ProgressiveSession(spark, config, root=root), cp)
    assert [r.batch_no for r in rest] == [3]
    want = list(ProgressiveSession(spark, config).run(red, Request(), SLICES))[-1]
    assert frames(rest[-1]) == frames(want)


@pytest.mark.parametrize("cost", ["rows", "seconds"])
def test_rhythm_in_the_session(spark, red, cost):
    session = ProgressiveSession(spark, Config(levels={5: 2.0}, bundler="none", m=2))
    slicer = RhythmSlicer(q.T0, q.T1, rhythm=200.0 if cost == "rows" else 1.0, w0=200 * 86400)
    out = list(session.run_rhythm(red, Request(), slicer, cost, limit_batches=4))
    assert len(out) >= 2
    if cost == "rows":
        rows = [r.value for r in session.measures().filter("metric = 'rows' AND step = 'query'").groupBy("batch_no").agg(F.max("value").alias("value")).orderBy("batch_no").collect()]
        assert all(r > 0 for r in rows) and slicer.n == len(rows)


def test_pair_ids_are_the_engine_s(spark):
    rows = [(0, 1), (5, 2**40), (123456789, 987654321), (-1, 7)]
    got = [r[0] for r in spark.createDataFrame(rows, "c_lo long, c_hi long").select(super_edge_id()).collect()]
    assert got == [level_step.pair_id(a, b) for a, b in rows]


def test_empty_and_unknown(spark, red):
    session = ProgressiveSession(spark, Config(levels=LEVELS, m=2))
    r = session.simplify_batch(red.limit(0))
    assert r.super_edges.isEmpty() and r.curves.isEmpty()
    assert session.simplify_batch(red).super_edges.count() > 0
    with pytest.raises(ValueError):
        ProgressiveSession(spark, Config(engine="auto"))


# --- options of the tree in memory ---------------------------------------------------------------------------


def some_edges(n, seed=3):
    rng = np.random.default_rng(seed)
    start = rng.uniform(0, 10, (n, 2))
    return np.concatenate((start, start + rng.normal((30, 3), 4, (n, 2))), axis=1)


def grown(n=160, **options):
    e = some_edges(n)
    t = small.SmallTree(0.6, **options)
    t.build(list(range(1, n // 4 + 1)), e[: n // 4], np.ones(n // 4))
    for i in range(n // 4, n):
        t.insert(i + 1, e[i])
    return t, e


def check(t, e):
    rows = {r[0]: r for r in t.rows()}
    assert {i for i, r in rows.items() if r[2] == "leaf"} == set(range(1, len(e) + 1))
    total = {}
    for i, r in rows.items():
        if r[1] is not None:
            total[r[1]] = total.get(r[1], 0) + np.array(r[5:])
    assert all(np.allclose(total[i], rows[i][5:]) for i in total)
    return rows


def test_relaxed_children_need_not_fit_but_strict_ones_do():
    misfits = []
    for strict in (False, True):
        t, e = grown(strict=strict)
        rows = check(t, e)
        wrong = 0
        for i, r in rows.items():
            children = t.below(i)
            if r[2] in ("inner", "replica") and len(children) > 1:
                table = small.edges_of(np.array([t.sums_of(c) for c in children]))
                wrong += sum(bool((small.compat(table[k], table[:k]) < 0.6).any()) for k in range(1, len(children)))
        misfits.append((wrong, t.splits, len(rows)))
    assert misfits[0][0] > 0 and misfits[0][1] == 0
    assert misfits[1][0] == 0 and misfits[1][1] > 0 and misfits[1][2] > misfits[0][2]


def test_bounds_of_branching_and_depth():
    t, e = grown(max_children=6)
    check(t, e)
    assert max(len(t.below(n)) for n, k in t.kind.items() if k != "leaf") <= 6
    t, e = grown(max_depth=2)
    check(t, e)
    inserted = [n for n in t.leaf if n > 40]
    assert max(t.depth_of(n) for n in inserted) <= 2


def test_cap_by_merging():
    t, e = grown()
    before = t.sums_of(0).copy()
    gone = t.compact(60)
    assert t.size() <= 60 and np.allclose(t.sums_of(0), before) and all(v in t.leaf for v in gone.values())
    assert len(gone) + len(t.leaf) == len(e)
    for n in (20, 10, 3):
        t.compact(n)
        assert t.size() <= n and np.allclose(t.sums_of(0), before)


def test_delete_undoes_insert():
    t, e = grown()
    for i in range(len(e), 40, -1):
        t.delete(i)
    u = small.SmallTree(0.6)
    u.build(list(range(1, 41)), e[:40], np.ones(40))
    assert np.allclose(t.sums_of(0), u.sums_of(0)) and set(t.kind) == set(u.kind)
