"""Brute force over all pairs is shared out among tasks."""

from edgeloom.operators.bundling.compat import compatible_pairs


def test_few_rows_are_dealt_before_they_are_paired(spark):
    rows = [(i, i % 7 * 1.0, i % 5 * 1.0, 10.0 + i % 3, 8.0 + i % 4) for i in range(40)] + [(40, 1.0, 1.0, 1.0, 1.0)]
    edges = spark.createDataFrame(rows, "id long, x1 double, y1 double, x2 double, y2 double").coalesce(1)
    brute = compatible_pairs(edges, 0.6, block=False)
    assert "RepartitionByExpression" in brute._jdf.queryExecution().optimizedPlan().toString()
    key = lambda df: sorted((r.a, r.b, round(r.ce, 6)) for r in df.collect())
    got = key(brute)
    assert got and got == key(compatible_pairs(edges, 0.6)) and all(40 not in p for p in got)
