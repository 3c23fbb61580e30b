"""SQL surface: temporary SQL functions (inlined by Catalyst, so they stay in code generation) and table functions."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

SQL_FUNCTIONS = {
    "edge_dist2": "(x1 DOUBLE, y1 DOUBLE, x2 DOUBLE, y2 DOUBLE) RETURNS DOUBLE RETURN (x1 - x2) * (x1 - x2) + (y1 - y2) * (y1 - y2)",
    "edge_cell": "(v DOUBLE, size DOUBLE) RETURNS BIGINT RETURN CAST(floor(v / size) AS BIGINT)",
    "edge_angle": "(x1 DOUBLE, y1 DOUBLE, x2 DOUBLE, y2 DOUBLE, u1 DOUBLE, v1 DOUBLE, u2 DOUBLE, v2 DOUBLE) RETURNS DOUBLE RETURN abs((x2 - x1) * (u2 - u1) + (y2 - y1) * (v2 - v1)) / sqrt(((x2 - x1) * (x2 - x1) + (y2 - y1) * (y2 - y1)) * ((u2 - u1) * (u2 - u1) + (v2 - v1) * (v2 - v1)))",
}


@udtf(returnType="batch_no: int, lo: double, hi: double")
class SliceTable:
    """slice_table(t0, t1, width): equal intervals over seconds."""

    def eval(self, t0: float, t1: float, width: float):
        k, lo = 1, float(t0)
        while lo < t1:
            yield k, lo, min(float(t1), lo + width)
            k, lo = k + 1, lo + width


@udtf(returnType="i: int, x: double, y: double")
class SubdivideTable:
    """subdivide_edge(x1, y1, x2, y2, m): m + 1 points of a straight edge."""

    def eval(self, x1: float, y1: float, x2: float, y2: float, m: int):
        for i in range(m + 1):
            yield i, x1 + (x2 - x1) * i / m, y1 + (y2 - y1) * i / m


def register(spark: SparkSession) -> None:
    for name, body in SQL_FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name} {body}")
    spark.udtf.register("slice_table", SliceTable)
    spark.udtf.register("subdivide_edge", SubdivideTable)


