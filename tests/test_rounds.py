"""Loops finish or say that they did not."""

import pytest

from edgeloom.operators.clustering import bulk


def test_unfinished_loops_raise(spark):
    points = spark.createDataFrame([(5, 1.0, i, 0.8 * i, 0.0) for i in range(8)], "level int, rho double, key long, x double, y double")
    with pytest.raises(RuntimeError):
        bulk.elect_founders(points, max_rounds=1)
    assert sorted(r.key for r in bulk.elect_founders(points).collect()) == [0, 2, 4, 6]


def test_founders_compare_points_with_one_point_a_cell(spark):
    """Many points in one place: the pairs of a round grow with the points, not with their square."""
    points = spark.range(20_000).selectExpr("5 AS level", "1.0D AS rho", "id AS key", "(id % 97) / 100D AS x", "(id % 89) / 100D AS y")
    found = sorted((r.key, r.x, r.y) for r in bulk.elect_founders(points).collect())
    want = []
    for i in range(20_000):
        x, y = (i % 97) / 100, (i % 89) / 100
        if all((x - a) ** 2 + (y - b) ** 2 > 1.0 for _, a, b in want):
            want.append((i, x, y))
    assert found == want
