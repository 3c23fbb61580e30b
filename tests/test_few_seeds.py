"""Groups of edges that fit nowhere, and paths of a deep tree: the same results in fewer scratch tables."""

import numpy as np
import pytest

from edgeloom.operators.bundling import tree


@pytest.fixture
def tables(monkeypatch):
    made = []
    keep = tree.materialize
    monkeypatch.setattr(tree, "materialize", lambda df, label, plain=False: made.append(label) or keep(df, label, plain))
    return made


def test_groups(spark, tables):
    rng = np.random.default_rng(8)
    rows = [(level, int(i), *map(float, rng.normal(0, [6, 1, 6, 1]))) for level in (4, 5) for i in rng.permutation(120) + 1]
    edges = spark.createDataFrame(rows, "level int, id long, x1 double, y1 double, x2 double, y2 double")
    groups = lambda few: sorted(map(tuple, tree.seed_groups(edges, 0.5, few=few).collect()))
    by_rounds, rounds = groups(0), len(tables)
    tables.clear()
    assert groups(tree.FEW) == by_rounds and len(tables) == 3 < rounds


def test_paths_of_a_deep_tree(spark, tables):
    depth = 20
    rows = [(5, -k, -(k - 1), "inner", 1.0, 2.0, 3.0, 4.0, 1) for k in range(1, depth + 1)] + [(5, 7, -depth, "leaf", 1.0, 2.0, 3.0, 4.0, 1), (4, -9, 0, "replica", 0.0, 0.0, 1.0, 1.0, 1), (4, 3, -9, "leaf", 0.0, 0.0, 1.0, 1.0, 1)]
    flat = spark.createDataFrame(rows, "level int, node_id long, parent_id long, kind string, sx1 double, sy1 double, sx2 double, sy2 double, w long")
    out = {(r.level, r.node_id): (r.depth, list(r.path)) for r in tree.with_paths(flat).collect()}
    chain = [-k for k in range(depth + 1)]
    assert all(out[5, -k] == (k, chain[: k + 1]) for k in range(depth + 1))
    assert out[5, 7] == (depth + 1, [*chain, 7]) and out[4, 3] == (2, [0, -9, 3]) and len(out) == depth + 5
    assert len(tables) <= 7
