"""Loops over components finish or say that they did not."""

import pytest

from edgeloom.llm.components import connected_components


def test_unfinished_components_raise(spark):
    edges = spark.createDataFrame([(i, i + 1) for i in range(40)], "a long, b long")
    with pytest.raises(RuntimeError):
        connected_components(edges, max_rounds=1)
    assert {r.root for r in connected_components(edges).collect()} == {0}
