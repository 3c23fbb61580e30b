"""Grid means: closed-form clusters of a batch (one per occupied cell and level), as seeds and for pre-aggregation."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .state import cluster_deltas, fold_super_edges


def cell_cluster(x: str, y: str) -> F.Column:
    """Id of the cell of width rho around a point, packed from its two indices."""
    return (F.floor(F.col(x) / F.col("rho")).cast("long") + 100_000) * 1_000_000 + F.floor(F.col(y) / F.col("rho")).cast("long") + 100_000


def assign_cells(batch: DataFrame, levels: DataFrame) -> DataFrame:
    """level, edge_id, c_l, c_r, how: every end joins its cell; short edges join the cell of their middle."""
    e = batch.select("edge_id", "x1", "y1", "x2", "y2").crossJoin(F.broadcast(levels))
    dx, dy = F.col("x1") - F.col("x2"), F.col("y1") - F.col("y2")
    short = dx * dx + dy * dy <= F.col("rho") * F.col("rho")
    e = e.withColumns({"mx": (F.col("x1") + F.col("x2")) / 2, "my": (F.col("y1") + F.col("y2")) / 2})
    middle, left, right = cell_cluster("mx", "my"), cell_cluster("x1", "y1"), cell_cluster("x2", "y2")
    how = F.when(short, "short").when(left == right, "absorbed").otherwise("nearest")
    return e.select("level", "edge_id", F.when(short, middle).otherwise(left).alias("c_l"), F.when(short, middle).otherwise(right).alias("c_r"), how.alias("how"))


def grid_state(batch: DataFrame, levels: DataFrame, batch_no: int = 1) -> tuple[DataFrame, DataFrame]:
    """(clusters, super edges) of a batch by cells: two aggregations, no iteration."""
    assigned = assign_cells(batch, levels)
    return cluster_deltas(assigned, batch), fold_super_edges(assigned, batch_no)


def collapse_pairs(batch: DataFrame, micro: float) -> DataFrame:
    """Edges with both ends in the same two micro-cells as one edge (their mean, a count, the smallest id).

    A map-side combinable pre-aggregation before the first shuffle; ends move by at most micro * sqrt(2).
    """
    cell = lambda v: F.floor(F.col(v) / F.lit(micro)).cast("long").alias(f"c{v}")
    return batch.groupBy(cell("x1"), cell("y1"), cell("x2"), cell("y2")).agg(F.min("edge_id").alias("edge_id"), *[F.avg(v).alias(v) for v in ("x1", "y1", "x2", "y2")], F.count(F.lit(1)).alias("raw")).drop("cx1", "cy1", "cx2", "cy2")
