"""Compatible pairs by tiles: every pair, without a call per edge or a set per edge."""

import numpy as np
import pytest

from edgeloom.operators.bundling import small


def some(n, seed=5):
    rng = np.random.default_rng(seed)
    ends = np.round(rng.normal(0, [30, 8, 30, 8], (n, 4)), 2)
    ends[::50, 2:] = ends[::50, :2]  # without a length
    ends[1::40] = ends[7]  # copies
    ends[2::45, 2:] = ends[2::45, :2] + 0.01
    return ends


@pytest.mark.parametrize("delta", [0.0, 0.3, 0.6, 0.95])
def test_pairs(delta):
    ends = some(700)
    want = {(i, j) for j, i in small.friends_among(list(range(len(ends))), ends, delta)}
    for tile in (7, 256):
        got = [(int(a), int(b)) for i, j in small.near_pairs(ends, delta, tile) for a, b in zip(i, j)]
        assert len(got) == len(want) and set(got) == want


def test_groups_are_those_of_the_scan():
    ends = some(500)
    order = np.random.default_rng(6).permutation(len(ends))
    friends = {}
    for a, b in small.friends_among(list(range(len(ends))), ends, 0.6):
        friends.setdefault(a, set()).add(b)
        friends.setdefault(b, set()).add(a)
    assert small.first_cliques(ends, 0.6, order) == small.greedy_cliques(order.tolist(), friends)


def test_no_call_per_edge(monkeypatch):
    """The tree and the full bundler of a level evaluate pairs as matrices; single values only next to the threshold."""
    calls = []
    value = small.compat
    monkeypatch.setattr(small, "compat", lambda e, q: calls.append(len(q)) or value(e, q))
    ends = some(2000)
    small.SmallTree(0.6).build(list(range(1, 2001)), ends, np.ones(2000))
    small.bend_all(ends, 0.6, 4, 1, 0.04, 0.1, 1e-3)
    assert len(calls) < 200


def test_curves_don_t_depend_on_what_is_kept(monkeypatch):
    ends = some(400)
    kept, pairs = small.bend_all(ends, 0.6, 4, 3, 0.04, 0.1, 1e-3)
    monkeypatch.setattr(small, "KEPT_PAIRS", 10)
    again, same = small.bend_all(ends, 0.6, 4, 3, 0.04, 0.1, 1e-3)
    assert pairs == same > 10 and np.allclose(kept, again, rtol=0, atol=1e-9)
