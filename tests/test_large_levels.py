"""Levels too large for one task: the full bundler's tiles meet in shares, and groups are found without all pairs."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from edgeloom.operators.bundling import small, spread
from edgeloom.operators.request import Request
from edgeloom.plans import queries as q
from edgeloom.plans.session import Config, ProgressiveSession
from edgeloom.storage import materialize


def some(n, seed=8):
    ends = np.round(np.random.default_rng(seed).normal(0, [30, 8, 30, 8], (n, 4)), 2)
    ends[::50, 2:] = ends[::50, :2]  # without a length
    ends[1::40] = ends[7]  # copies
    return ends


@pytest.mark.parametrize("shares", [1, 3, 40])
def test_shares_pull_as_the_whole(shares):
    ends = some(1500)
    ends = ends[small.tile_order(ends)]
    whole, pairs = small.bend_all(ends, 0.6, 4, 1, 0.04, 0.1, 1e-4)
    parts = [small.pulls(ends, small.lines(ends, 4), 0.6, 1e-4, s, shares) for s in range(shares)]
    curves = small.moved(small.lines(ends, 4), sum(f for f, _ in parts), small.stiff(ends, 4, 0.1), 0.04)
    assert sum(n for _, n in parts) == pairs > 1000 and np.allclose(curves, whole, rtol=1e-9, atol=1e-9)


@pytest.mark.parametrize("iters", [1, 2])
def test_sessions_spread_large_levels(spark, monkeypatch, iters):
    red = materialize(q._trade(spark, "/root/testdata/sf0.001", Request(("red",))), "red")
    results = []
    for most in (spread.SHARE, 50):
        monkeypatch.setattr(spread, "SHARE", most)
        session = ProgressiveSession(spark, Config("nearest", "full", levels={4: 4.0, 6: 1.0}, m=4, iters=iters), f"share-{most}")
        r = session.simplify_batch(red)
        points = r.curves.select("level", "id", "batch_no", F.posexplode("pts").alias("i", "p")).select("level", "id", "batch_no", "i", "p.x", "p.y").orderBy("level", "id", "i").collect()
        counts = session.measures().filter("metric IN ('pairs', 'curves')").groupBy("level", "metric").agg(F.sum("value").alias("n")).orderBy("level", "metric").collect()
        results.append((points, counts, session.commits[1].get("curves")))
    (one, counts, none), (two, same, spread_) = results
    assert not none and spread_ and counts == same
    assert [x[:4] for x in one] == [x[:4] for x in two] and np.allclose([x[4:] for x in one], [x[4:] for x in two], rtol=1e-9, atol=1e-9)


def test_groups_make_no_pairs(monkeypatch):
    """Groups and loners of several blocks are those of the scan; no list of pairs is made for them."""
    ends = some(900)
    ends[100:110] += 5000 * np.arange(1, 11)[:, None]  # friends of none
    order = np.random.default_rng(9).permutation(len(ends))
    friends = {}
    for a, b in small.friends_among(list(range(len(ends))), ends, 0.6):
        friends.setdefault(a, set()).add(b)
        friends.setdefault(b, set()).add(a)
    monkeypatch.setattr(small, "near_pairs", None)
    for block in (64, 1024):
        monkeypatch.setattr(small, "BLOCK", block, raising=False)
        assert small.first_cliques(ends, 0.6, order) == small.greedy_cliques(order.tolist(), friends)
