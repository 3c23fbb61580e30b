"""Nearest neighbours by blocks: all pairs, exact values, ties by id, copies that don't add up."""

import numpy as np
import pandas as pd

from edgeloom.sources import networks


def test_copies_give_k_others_each():
    ids = np.arange(3_000)
    frame = lambda i, e: pd.DataFrame({i: ids, e: [[0.25, 0.5, 0.125]] * 3_000})
    out = networks._best_of_blocks(3)(frame("vec_id", "e"), frame("other", "f"))
    assert 9_000 <= len(out) < 9_100 and (out["dot"] == 0.25**2 + 0.5**2 + 0.125**2).all()
    assert sorted(out[out.vec_id == 2_000].other)[:3] == [0, 1, 2] and sorted(out[out.vec_id == 1].other)[:3] == [0, 2, 3]


def test_blocks_change_nothing(spark, data):
    key = lambda df: sorted((r.edge_id, r.to_id, r.sim) for r in df.collect())
    one, many = key(networks.neighbour_edges(spark, data)), key(networks.neighbour_edges(spark, data, block_rows=150))
    assert one and one == many
