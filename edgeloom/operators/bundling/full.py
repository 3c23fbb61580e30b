"""The full force-directed bundler (baseline) and its variants: every iteration is one join and one aggregation."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ...functions.geometry import dist2, electro, orient, point, refine, spring, subdivide
from ...storage import discard, materialize
from .compat import ENDS, compatible_pairs

EPS = 1e-4


def oriented(edges: DataFrame) -> DataFrame:
    """Edges with ends from left to right (other columns are kept)."""
    return edges.withColumns(dict(zip(ENDS, orient(*ENDS))))


def straight(edges: DataFrame, m: int, by: tuple[str, ...] = ()) -> DataFrame:
    """``by``, id, len, w, pts of straight oriented edges."""
    w = F.col("w") if "w" in edges.columns else F.lit(1)
    return oriented(edges).select(*by, "id", F.sqrt(dist2(*ENDS)).alias("len"), w.cast("double").alias("w"), subdivide(ENDS, m).alias("pts"))


def force_step(curves: DataFrame, partners: DataFrame, m: int, stiffness: float, step: float, eps: float = EPS, weighted: bool = False, fixed: DataFrame | None = None, by: tuple[str, ...] = ()) -> DataFrame:
    """One move of all inner points.  partners: ``by``, a, b (b pulls a).  ``fixed`` curves pull but don't move.

    Sums are taken per point as plain aggregates, so partial sums combine before the shuffle.
    """
    pull = curves if fixed is None else curves.unionByName(fixed)
    other = pull.select(*by, F.col("id").alias("b"), F.col("pts").alias("q"), F.col("w").alias("qw"))
    pairs = partners.join(curves.select(*by, F.col("id").alias("a"), "pts"), [*by, "a"]).join(other, [*by, "b"])
    sums = []
    for i in range(1, m):
        fx, fy = electro(F.col("pts")[i], F.col("q")[i], F.col("qw") if weighted else F.lit(1.0), eps)
        sums += [F.sum(fx).alias(f"fx{i}"), F.sum(fy).alias(f"fy{i}")]
    forces = pairs.groupBy(*by, F.col("a").alias("id")).agg(*sums)
    joined = curves.join(forces, [*by, "id"], "left")
    zero = F.lit(0.0)
    ex = F.array(zero, *[F.coalesce(f"fx{i}", zero) for i in range(1, m)], zero)
    ey = F.array(zero, *[F.coalesce(f"fy{i}", zero) for i in range(1, m)], zero)
    k = F.when(F.col("len") > 0, F.lit(float(stiffness)) * m / F.col("len")).otherwise(zero)
    joined = joined.withColumns({"_k": k, "_ex": ex, "_ey": ey})

    def move(p, i):
        sx, sy = spring(F.col("pts"), i, F.col("_k"))
        inner = (i > 0) & (i < m)
        return F.when(inner, point(p["x"] + F.lit(step) * (sx + F.col("_ex")[i]), p["y"] + F.lit(step) * (sy + F.col("_ey")[i]))).otherwise(p)

    return joined.withColumn("pts", F.transform("pts", move)).select(*by, "id", "len", "w", "pts")


def plan_schedule(schedule: str, m: int, iters: int, step: float, cycles: int) -> list[tuple[int, int, float]]:
    """(points' segments, iterations, step) per cycle: one cycle, or cycles that double points, halve steps and shrink iterations by a third."""
    if schedule == "fixed":
        return [(m, iters, step)]
    out = []
    for c in range(cycles):
        out.append((m * 2**c, max(1, round(iters * (2 / 3) ** c)), step / 2**c))
    return out


def bundle_full(edges: DataFrame, delta: float = 0.6, m: int = 8, iters: int = 10, step: float = 0.04, stiffness: float = 0.1, eps: float = EPS, schedule: str = "fixed", cycles: int = 3, weighted: bool = False, block: bool = True, cut_every: int = 1, by: tuple[str, ...] = ()) -> DataFrame:
    """Curves of all edges, each pulled by every compatible edge of equal ``by``.  edges: ``by``, id, x1..y2 [, w].  Returns ``by``, id, pts.

    Pairs are found once and written.  An iteration reads its curves three times, so lineage is cut after each.
    """
    flat = oriented(edges)
    one_way = compatible_pairs(flat.select(*by, "id", *ENDS), delta, block, by)
    partners = materialize(one_way.select(*by, "a", "b").unionByName(one_way.select(*by, F.col("b").alias("a"), F.col("a").alias("b"))), "bundle-pairs")
    return _iterate(straight(edges, m, by), partners, plan_schedule(schedule, m, iters, step, cycles), stiffness, eps, weighted, cut_every, None, by).select(*by, "id", "pts")


def _iterate(curves: DataFrame, partners: DataFrame, plan: list[tuple[int, int, float]], stiffness: float, eps: float, weighted: bool, cut_every: int, fixed: DataFrame | None, by: tuple[str, ...] = ()) -> DataFrame:
    done, held = 0, None
    for c, (m, iters, step) in enumerate(plan):
        if c:
            curves = curves.withColumn("pts", refine(F.col("pts")))
        for _ in range(iters):
            curves, done = force_step(curves, partners, m, stiffness, step, eps, weighted, fixed, by), done + 1
            if done % cut_every == 0:
                curves = materialize(curves, "bundle-curves")
                if held is not None:
                    discard(held)
                held = curves
    return curves


def bundle_naive(new: DataFrame, seen: DataFrame, delta: float = 0.6, m: int = 8, iters: int = 10, step: float = 0.04, stiffness: float = 0.1, eps: float = EPS, block: bool = True) -> DataFrame:
    """Curves of the new edges only, each pulled by all compatible edges received so far (seen ones stay straight)."""
    a, b = oriented(new).select("id", *ENDS), oriented(seen).select("id", *ENDS)
    inside = compatible_pairs(a, delta, block).select("a", "b")
    across = compatible_pairs(a, delta, block, others=b).select("a", "b")
    partners = materialize(inside.unionByName(inside.select(F.col("b").alias("a"), F.col("a").alias("b"))).unionByName(across), "naive-pairs")
    return _iterate(straight(new, m), partners, [(m, iters, step)], stiffness, eps, False, 1, straight(seen, m)).select("id", "pts")


def bundle_cumulative(batches: list[DataFrame], upto: int, **options) -> DataFrame:
    """The baseline's way in a progressive answer: all batches up to ``upto`` are bundled again."""
    union = batches[0]
    for b in batches[1:upto]:
        union = union.unionByName(b)
    return bundle_full(union, **options)


def cached_full_bundle(edges: DataFrame, predicate: F.Column, **options) -> DataFrame:
    """Stand-in for an in-memory viewer: filter by keyword, then bundle everything that is left."""
    kept = materialize(edges.filter(predicate).select(F.col("edge_id").alias("id"), *ENDS), "viewer")
    return bundle_full(kept, **options)
