"""Elections end by the scan itself when few items are left: the same outcome in fewer tables."""

import numpy as np
import pytest

from edgeloom.operators.clustering import bulk


@pytest.fixture
def tables(monkeypatch):
    made = []
    keep = bulk.materialize
    monkeypatch.setattr(bulk, "materialize", lambda df, label, plain=False: made.append(label) or keep(df, label, plain))
    return made


def test_founders(spark, tables):
    rng = np.random.default_rng(3)
    rows = [(level, rho, int(k), *(rng.integers(0, 4000, 2) / 256).tolist()) for level, rho in ((4, 2.0), (5, 1.0)) for k in rng.permutation(300)]
    points = spark.createDataFrame(rows, "level int, rho double, key long, x double, y double")
    found = lambda few: sorted(map(tuple, bulk.elect_founders(points, few=few).collect()))
    by_rounds = found(0)
    rounds, tables[:] = len(tables), []
    assert found(bulk.FEW) == by_rounds == found(100) and len(tables) > 3
    tables.clear()
    found(bulk.FEW)
    assert rounds > 5 and len(tables) == 2


def test_super_edges(spark, tables):
    rng = np.random.default_rng(4)
    pairs, proposed = [], []
    for level in (4, 5):
        for e in range(200):
            mine = {tuple(sorted(rng.choice(12, 2, replace=False).tolist())) for _ in range(4)}
            pairs += [(level, e, *p) for p in sorted(mine)]
            proposed.append((level, e, *sorted(mine)[0]))
    columns = "level int, edge_id long, c_lo long, c_hi long"
    pairs, proposed, existing = spark.createDataFrame(pairs, columns), spark.createDataFrame(proposed, columns), spark.createDataFrame([(4, 0, 1)], "level int, c_lo long, c_hi long")
    made = lambda few: sorted(map(tuple, bulk.elect_super_edges(pairs, proposed, existing, few=few).collect()))
    by_rounds = made(0)
    rounds = len(tables)
    tables.clear()
    assert made(bulk.FEW) == by_rounds and len(tables) == 2 < rounds
    assert made(50) == by_rounds
