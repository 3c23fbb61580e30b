"""Queries read a given table."""

import __spark_entry__ as entry


def test_slices_span_the_orders(spark, data):
    out = entry.queries()["slices_fixed"](spark, data)
    assert any(f.endswith("orders.parquet") for f in out.inputFiles())
    rows = sorted(out.collect())
    assert [r.batch_no for r in rows] == list(range(1, len(rows) + 1)) and all(a.hi == b.lo for a, b in zip(rows, rows[1:]))
