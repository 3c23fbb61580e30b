"""The tree bundler: each new edge bends towards its parent proxy only, inside one row, without a shuffle."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ...functions.geometry import dist2, electro, point, spring, subdivide
from .compat import ENDS
from .full import EPS
from . import small, tree as bundle_tree

PROXY = tuple(f"p_{c}" for c in ENDS)


def curve(m: int = 8, iters: int = 10, step: float = 0.04, stiffness: float = 0.1, eps: float = EPS, clamp: str = "proxy") -> Column:
    """Polyline of the row's edge (x1..y2) under springs and the weighted force of its proxy (p_x1..p_y2, weight pw).

    clamp: "none" moves by step times force; "proxy" cuts the electrostatic part of a move to the distance
    that is left to the proxy, so a heavy proxy attracts but isn't overshot.
    """
    start, target = subdivide(ENDS, m), subdivide(PROXY, m)
    length = F.sqrt(dist2(*ENDS))
    k = F.when(length > 0, F.lit(float(stiffness)) * m / length).otherwise(F.lit(0.0))

    def once(pts: Column, _: Column) -> Column:
        def move(p: Column, i: Column) -> Column:
            sx, sy = spring(pts, i, k)
            q = F.element_at(F.col("_target"), i + 1)
            fx, fy = electro(p, q, F.col("pw").cast("double"), eps)
            mx, my = F.lit(step) * fx, F.lit(step) * fy
            if clamp == "proxy":
                dx, dy = q["x"] - p["x"], q["y"] - p["y"]
                over = mx * mx + my * my > dx * dx + dy * dy
                mx, my = F.when(over, dx).otherwise(mx), F.when(over, dy).otherwise(my)
            inner = (i > 0) & (i < m)
            return F.when(inner, point(p["x"] + F.lit(step) * sx + mx, p["y"] + F.lit(step) * sy + my)).otherwise(p)

        return F.transform(pts, move)

    return F.aggregate(F.sequence(F.lit(1), F.lit(iters)), start, once) if iters else start, target


def with_curves(rows: DataFrame, **options) -> DataFrame:
    """Rows with edge, proxy and weight, plus ``pts``."""
    pts, target = curve(**options)
    return rows.withColumn("_target", target).withColumn("pts", pts).drop("_target")


def proxies(tree: DataFrame, refs: DataFrame | None = None) -> DataFrame:
    """level, id, the leaf's straight edge, its parent's edge and weight; a many-to-one join on the parent."""
    leaves = bundle_tree.node_edges(tree.filter("kind = 'leaf'"), ("parent_id",))
    if refs is not None:
        leaves = leaves.join(refs.select("level", "id"), ["level", "id"], "left_semi")
    up = bundle_tree.node_edges(tree.filter("kind <> 'leaf'"), ("w",)).select("level", F.col("id").alias("parent_id"), *[F.col(c).alias(f"p_{c}") for c in ENDS], F.col("w").alias("pw"))
    return leaves.join(up, ["level", "parent_id"])


def bundle_incremental(tree: DataFrame, refs: DataFrame | None = None, native: bool = False, **options) -> DataFrame:
    """Curves (level, id, parent_id, pw, pts) of the given leaves, or of all; proxies in the tree stay straight.

    Array arithmetic on Arrow batches is the default: 7,500 curves of 9 points and 10 iterations took 0.5 s
    against 7.7 s for the native lambdas, which are evaluated outside code generation.
    """
    rows = proxies(tree, refs).select("level", "id", "parent_id", "pw", *ENDS, *PROXY)
    curved = with_curves(rows, **options) if native else curves_in_batches(rows, **options)
    return curved.select("level", "id", "parent_id", "pw", "pts")


def bundle_by_tree(tree: DataFrame, edges: DataFrame, delta: float = 0.6, first: bool = False, **options) -> tuple[DataFrame, DataFrame]:
    """A batch: insert (or build, for the first) and bend its edges.  Returns (tree, curves)."""
    tree = bundle_tree.build_tree(edges, delta) if first else bundle_tree.insert_edges(tree, edges, delta)
    return tree, bundle_incremental(tree, edges.select("level", "id"), **options)


def curves_in_batches(rows: DataFrame, m: int = 8, iters: int = 10, step: float = 0.04, stiffness: float = 0.1, eps: float = EPS, clamp: str = "proxy") -> DataFrame:
    """The same curves by Arrow batches and array arithmetic: an alternative to the native lambdas."""
    schema = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in rows.schema) + ", pts array<struct<x: double, y: double>>"

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            p = small.bend(b[list(ENDS)].to_numpy(np.float64), b[list(PROXY)].to_numpy(np.float64), b["pw"].to_numpy(np.float64), m, iters, step, stiffness, eps, clamp)
            yield b.assign(pts=[[{"x": x, "y": y} for x, y in row] for row in p.tolist()])

    return rows.mapInPandas(run, schema)


def proxy_error(a: DataFrame, b: DataFrame) -> DataFrame:
    """Mean distance between the points of two sets of curves, per level: how far one parent stands for all children."""
    other = b.select("level", "id", F.col("pts").alias("q"))
    gap = F.aggregate(F.zip_with("pts", "q", lambda p, q: F.sqrt(dist2(p["x"], p["y"], q["x"], q["y"]))), F.lit(0.0), lambda s, d: s + d) / F.size("pts")
    return a.join(other, ["level", "id"]).groupBy("level").agg(F.round(F.avg(gap), 6).alias("mean_gap"), F.round(F.max(gap), 6).alias("max_gap"), F.count(F.lit(1)).alias("curves"))
