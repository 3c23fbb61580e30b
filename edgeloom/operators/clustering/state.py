"""State as sums: signed deltas are added by key, in any order."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def apply_deltas(state: DataFrame, deltas: DataFrame, keys: list[str], sums: list[str], weight: str = "n") -> DataFrame:
    """Union, group, sum; rows whose weight falls to 0 vanish.  Other columns keep their smallest value."""
    rest = [c for c in state.columns if c not in keys and c not in sums]
    both = state.unionByName(deltas.select(*state.columns))
    return both.groupBy(*keys).agg(*[F.sum(c).alias(c) for c in sums], *[F.min(c).alias(c) for c in rest]).filter(F.col(weight) != 0).select(*state.columns)


def apply_cluster_deltas(clusters: DataFrame, deltas: DataFrame) -> DataFrame:
    return apply_deltas(clusters, deltas, ["level", "cluster_id"], ["sx", "sy", "n", "n_from", "n_to"])


def apply_super_edge_deltas(super_edges: DataFrame, deltas: DataFrame) -> DataFrame:
    """Weights add up; batch_no stays the first batch of the edge."""
    return apply_deltas(super_edges, deltas, ["level", "c_lo", "c_hi"], ["w", "w_fwd", "w_rev"], "w")


def cluster_deltas(assigned: DataFrame, edges: DataFrame) -> DataFrame:
    """Sums that a round adds to clusters.  assigned: level, edge_id, c_l, c_r, how.  edges: edge_id, x1, y1, x2, y2."""
    j = assigned.join(edges.select("edge_id", "x1", "y1", "x2", "y2"), "edge_id")
    short = F.col("how") == "short"
    one = F.lit(1).cast("long")
    none = F.lit(0).cast("long")
    middle = j.filter(short).select("level", F.col("c_l").alias("cluster_id"), ((F.col("x1") + F.col("x2")) / 2).alias("sx"), ((F.col("y1") + F.col("y2")) / 2).alias("sy"), one.alias("n"), one.alias("n_from"), one.alias("n_to"))
    left = j.filter(~short).select("level", F.col("c_l").alias("cluster_id"), F.col("x1").alias("sx"), F.col("y1").alias("sy"), one.alias("n"), one.alias("n_from"), none.alias("n_to"))
    right = j.filter(~short).select("level", F.col("c_r").alias("cluster_id"), F.col("x2").alias("sx"), F.col("y2").alias("sy"), one.alias("n"), none.alias("n_from"), one.alias("n_to"))
    return middle.unionByName(left).unionByName(right).groupBy("level", "cluster_id").agg(*[F.sum(c).alias(c) for c in ("sx", "sy", "n", "n_from", "n_to")])


def fold_super_edges(assigned: DataFrame, batch_no: int = 1, loops: str = "drop") -> DataFrame:
    """Unordered cluster pairs with raw-edge counts, in all and per direction."""
    links = assigned.filter(F.col("how") != "short")
    if loops == "drop":
        links = links.filter("c_l <> c_r")
    fwd = (F.col("c_l") < F.col("c_r")).cast("long")
    return links.groupBy("level", F.least("c_l", "c_r").alias("c_lo"), F.greatest("c_l", "c_r").alias("c_hi")).agg(F.count(F.lit(1)).alias("w"), F.sum(fwd).alias("w_fwd"), F.sum(1 - fwd).alias("w_rev")).withColumn("batch_no", F.lit(batch_no))


def index_super_edges(super_edges: DataFrame, clusters: DataFrame, levels: DataFrame) -> DataFrame:
    """Cell-pair index: super edges under the cells (rho wide) of their ends' centres.

    Built from the current centres, so a centre that changes its cell re-keys its edges in the same commit.
    """
    c = clusters.join(F.broadcast(levels), "level")
    cells = c.select("level", "cluster_id", F.floor(F.col("sx") / F.col("n") / F.col("rho")).cast("long").alias("gx"), F.floor(F.col("sy") / F.col("n") / F.col("rho")).cast("long").alias("gy"))
    lo = cells.select("level", F.col("cluster_id").alias("c_lo"), F.col("gx").alias("lo_gx"), F.col("gy").alias("lo_gy"))
    hi = cells.select("level", F.col("cluster_id").alias("c_hi"), F.col("gx").alias("hi_gx"), F.col("gy").alias("hi_gy"))
    return super_edges.join(lo, ["level", "c_lo"]).join(hi, ["level", "c_hi"])
