"""Joining clustering and bundling: which drawn super edges shift, what that does to the tree and to layers.

DRAWN: level, c_lo, c_hi, id, batch_no, x1, y1, x2, y2 - super edges with the ends at which they were last drawn.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.geometry import crosses_box, dist2, in_box
from .clustering.common import centres


def super_edge_id(lo: str = "c_lo", hi: str = "c_hi") -> F.Column:
    """A positive id below 2**56 from the pair of clusters."""
    return F.pmod(F.xxhash64(F.col(lo), F.col(hi)), F.lit((1 << 56) - 1)) + 1


def drawn_at_centres(super_edges: DataFrame, clusters: DataFrame) -> DataFrame:
    """Super edges with their ends at the current centres."""
    c = centres(clusters)
    lo = c.select("level", F.col("cluster_id").alias("c_lo"), F.col("cx").alias("x1"), F.col("cy").alias("y1"))
    hi = c.select("level", F.col("cluster_id").alias("c_hi"), F.col("cx").alias("x2"), F.col("cy").alias("y2"))
    return super_edges.join(lo, ["level", "c_lo"]).join(hi, ["level", "c_hi"]).select("level", "c_lo", "c_hi", super_edge_id().alias("id"), "batch_no", "x1", "y1", "x2", "y2")


def moved_clusters(before: DataFrame, after: DataFrame) -> DataFrame:
    """Clusters of both states whose centre differs: level, cluster_id and both centres."""
    old = centres(before).select("level", "cluster_id", F.col("cx").alias("ox"), F.col("cy").alias("oy"))
    return old.join(centres(after), ["level", "cluster_id"]).filter("ox <> cx OR oy <> cy")


def affected_eager(drawn: DataFrame, moved: DataFrame) -> DataFrame:
    """Drawn super edges at a cluster that moved."""
    lo = drawn.join(moved.select("level", F.col("cluster_id").alias("c_lo")), ["level", "c_lo"], "left_semi")
    hi = drawn.join(moved.select("level", F.col("cluster_id").alias("c_hi")), ["level", "c_hi"], "left_semi")
    return lo.unionByName(hi).distinct()


def affected_relaxed(drawn: DataFrame, clusters: DataFrame, levels: DataFrame) -> DataFrame:
    """Drawn super edges with a drawn end outside its cluster's boundary (a disc of rho around the current centre)."""
    c = centres(clusters).join(F.broadcast(levels), "level")
    lo = c.select("level", F.col("cluster_id").alias("c_lo"), F.col("cx").alias("lx"), F.col("cy").alias("ly"), (F.col("rho") * F.col("rho")).alias("r2"))
    hi = c.select("level", F.col("cluster_id").alias("c_hi"), F.col("cx").alias("hx"), F.col("cy").alias("hy"))
    j = drawn.join(lo, ["level", "c_lo"]).join(hi, ["level", "c_hi"])
    return j.filter((dist2("x1", "y1", "lx", "ly") > F.col("r2")) | (dist2("x2", "y2", "hx", "hy") > F.col("r2"))).select(*drawn.columns)


def layer_ops(affected: DataFrame, batch_no: int, render: str = "layers", drawn: DataFrame | None = None) -> DataFrame:
    """LAYER_OP: level, batch_no, layer, op, reason.

    layers: layers (first batches) of affected edges are hidden and redrawn, and the batch's own layer is
    drawn.  scratch: every layer that exists is redrawn.
    """
    touched = (drawn if render == "scratch" and drawn is not None else affected).select("level", F.col("batch_no").alias("layer")).distinct().filter(F.col("layer") < batch_no)
    levels = (drawn if drawn is not None else affected).select("level").distinct()
    rows = lambda df, op, reason: df.select("level", F.lit(batch_no).alias("batch_no"), "layer", F.lit(op).alias("op"), F.lit(reason).alias("reason"))
    why = "scratch" if render == "scratch" else "shifted"
    return rows(touched, "hide", why).unionByName(rows(touched, "redraw", why)).unionByName(rows(levels.withColumn("layer", F.lit(batch_no)), "draw", "new"))


def visible(drawn: DataFrame, level: int, box: tuple[float, float, float, float]) -> DataFrame:
    """Super edges of a level that have a point in the box: zoom is another level, pan another box; nothing is recomputed."""
    return drawn.filter((F.col("level") == level) & crosses_box("x1", "y1", "x2", "y2", box))


def visible_clusters(clusters: DataFrame, level: int, box: tuple[float, float, float, float]) -> DataFrame:
    return centres(clusters.filter(F.col("level") == level)).filter(in_box("cx", "cy", box))


def raw_layer(edges: DataFrame) -> DataFrame:
    """Edges as they are, for drawing without simplification."""
    return edges.select("edge_id", "x1", "y1", "x2", "y2")
