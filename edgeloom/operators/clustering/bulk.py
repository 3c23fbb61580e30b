"""Bulk rounds: the greedy rules for a whole batch at once, with centres frozen inside a round.

One primitive, first-come election, replaces every greedy scan: an undecided item founds if no undecided item
with a smaller key conflicts with it, and follows if it conflicts with a founder of smaller key.  The outcome
is that of the sequential scan; the number of rounds is small.  Every round's table is written to shared
storage, so lineage and driver traffic stay small.  What is open after a round does not depend on who founded before, so
when few items are left the scan itself ends the election, in one task a level instead of many rounds for a few items each.
"""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ...functions.geometry import cell_of, dist2
from ...storage import materialize, rounds
from . import common, state
from .fold import Fold

#: Open items, of all levels, from which on the scan ends an election.
FEW = 5_000


def _scan_points(points: pd.DataFrame) -> pd.DataFrame:
    """Founders of one level by the scan in key order."""
    fold = Fold(float(points["rho"].iloc[0]), freeze=True)
    points = points.sort_values("key")
    for key, x, y in zip(*(points[c].tolist() for c in ("key", "x", "y"))):
        if not fold.near(x, y):
            fold.found(key, x, y)
    return points[points["key"].isin(list(fold.at))]


def _scan_pairs(open_: pd.DataFrame, held: pd.DataFrame) -> pd.DataFrame:
    """Edges of one level that make their pair, by the scan in edge-id order."""
    pairs: dict[int, list[tuple[int, int]]] = {}
    for e, lo, hi in zip(*(held[c].tolist() for c in ("edge_id", "c_lo", "c_hi"))):
        pairs.setdefault(e, []).append((lo, hi))
    made: dict[tuple[int, int], int] = {}
    open_ = open_.sort_values("edge_id")
    for e, lo, hi in zip(*(open_[c].tolist() for c in ("edge_id", "c_lo", "c_hi"))):
        if not any(p in made for p in pairs.get(e, ())):
            made[lo, hi] = e
    return open_[open_["edge_id"].isin(list(made.values()))]


def elect_founders(points: DataFrame, max_rounds: int | None = None, few: int = FEW) -> DataFrame:
    """Founders among points without a centre.  points: level, rho, key, x, y.  Returns level, key, x, y.

    In key order a point founds a cluster unless an earlier founder lies within rho.  Cells of side rho / 2 hold only
    points within rho of each other, so of a cell's open points only the earliest can found next: a round compares the
    open points with at most one point per cell near them, not with each other.  A limit of rounds is one on rounds alone.
    """
    open_ = materialize(points.select("level", "rho", "key", "x", "y"), "founders-open", plain=True)
    founders = None
    for _ in rounds(max_rounds, "the election of founders"):
        left = open_.count()
        if not left:
            break
        if left <= few and max_rounds is None:
            new = materialize(open_.groupBy("level").applyInPandas(_scan_points, open_.schema), "founders-new", plain=True)
            founders = new if founders is None else founders.unionByName(new)
            break
        half = F.col("rho") / 2
        celled = open_.withColumn("gx", cell_of("x", half)).withColumn("gy", cell_of("y", half))
        earliest = celled.groupBy("level", "gx", "gy").agg(F.min(F.struct("key", "x", "y", "rho")).alias("p"))
        near = earliest.select("level", F.col("gx").alias("cx"), F.col("gy").alias("cy"), F.col("p.key").alias("key"), F.col("p.x").alias("px"), F.col("p.y").alias("py"), F.col("p.rho").alias("rho"))
        reach = lambda c: F.explode(F.sequence(F.col(c) - 2, F.col(c) + 2))
        # 25 rows for each of a table that Catalyst takes for small: never to be broadcast
        near = near.withColumn("gx", reach("cx")).withColumn("gy", reach("cy")).hint("merge")
        met = near.join(celled.select("level", "gx", "gy", F.col("key").alias("other"), "x", "y"), ["level", "gx", "gy"])
        blocked = met.filter((F.col("other") < F.col("key")) & (dist2("px", "py", "x", "y") <= F.col("rho") * F.col("rho"))).select("level", "key").distinct()
        new = earliest.select("level", "p.rho", "p.key", "p.x", "p.y").join(blocked, ["level", "key"], "left_anti").select("level", "rho", "key", "x", "y")
        new = materialize(new, "founders-new", plain=True)
        founders = new if founders is None else founders.unionByName(new)
        covered = common.candidates(open_, new.select("level", F.col("key").alias("cluster_id"), F.col("x").alias("cx"), F.col("y").alias("cy")), ("key",)).filter("cluster_id <= key").select("level", "key").distinct()
        open_ = materialize(open_.join(covered, ["level", "key"], "left_anti"), "founders-open", plain=True)
    return points.select("level", "key", "x", "y").limit(0) if founders is None else founders.select("level", "key", "x", "y")


def _placed(batch: DataFrame, clusters: DataFrame, levels: DataFrame) -> tuple[DataFrame, DataFrame, DataFrame, DataFrame]:
    """(merged points, long edges, candidates of all points, founders) of a batch against frozen centres."""
    points, long_edges = common.split_short(common.expand_levels(batch, levels))
    points, long_edges = materialize(points, "round-short", plain=True), materialize(long_edges, "round-long", plain=True)
    everyone = points.unionByName(common.vertices(long_edges)).withColumn("key", common.vertex_key())
    old = common.candidates(everyone, common.centres(clusters))
    lonely = everyone.join(old.select("level", "edge_id", "side").distinct(), ["level", "edge_id", "side"], "left_anti")
    founders = materialize(elect_founders(lonely), "round-founders", plain=True)
    new = common.candidates(everyone, founders.select("level", F.col("key").alias("cluster_id"), F.col("x").alias("cx"), F.col("y").alias("cy")), ("edge_id", "side", "key")).filter("cluster_id <= key").drop("key")
    return points, long_edges, materialize(old.unionByName(new), "round-candidates", plain=True), founders


def nearest_round(batch: DataFrame, clusters: DataFrame, levels: DataFrame) -> DataFrame:
    """Each end joins its nearest centre.  Returns level, edge_id, c_l, c_r, how."""
    points, _, cands, _ = _placed(batch, clusters, levels)
    best = common.nearest_of(cands)
    return _with_short(_pair(best), best)


def _pair(best: DataFrame) -> DataFrame:
    left = best.filter("side = 'L'").select("level", "edge_id", F.col("cluster_id").alias("c_l"), F.col("d2").alias("d2_l"))
    right = best.filter("side = 'R'").select("level", "edge_id", F.col("cluster_id").alias("c_r"), F.col("d2").alias("d2_r"))
    return left.join(right, ["level", "edge_id"])


def _how() -> F.Column:
    return F.when(F.col("c_l") == F.col("c_r"), "absorbed").otherwise("nearest")


def _with_short(long_: DataFrame, best: DataFrame) -> DataFrame:
    short = best.filter("side = 'M'").select("level", "edge_id", F.col("cluster_id").alias("c_l"), F.col("cluster_id").alias("c_r"), F.lit("short").alias("how"))
    long_ = long_ if "how" in long_.columns else long_.withColumn("how", _how())
    return long_.select("level", "edge_id", "c_l", "c_r", "how").unionByName(short)


def pair_candidates(cands: DataFrame) -> DataFrame:
    """All candidate pairs of each long edge with their score: level, edge_id, c_l, c_r, score."""
    left = cands.filter("side = 'L'").select("level", "edge_id", F.col("cluster_id").alias("c_l"), F.col("d2").alias("d2_l"))
    right = cands.filter("side = 'R'").select("level", "edge_id", F.col("cluster_id").alias("c_r"), F.col("d2").alias("d2_r"))
    return left.join(right, ["level", "edge_id"]).filter("c_l <> c_r").select("level", "edge_id", "c_l", "c_r", (F.col("d2_l") + F.col("d2_r")).alias("score"), F.least("c_l", "c_r").alias("c_lo"), F.greatest("c_l", "c_r").alias("c_hi"))


def match_all_pairs(cands: DataFrame, super_edges: DataFrame) -> DataFrame:
    """Candidate pairs joined by a super edge, by looking every pair up (d squared pairs an edge)."""
    return pair_candidates(cands).join(super_edges.select("level", "c_lo", "c_hi"), ["level", "c_lo", "c_hi"])


def match_cell_pairs(long_edges: DataFrame, super_edges: DataFrame, clusters: DataFrame, levels: DataFrame) -> DataFrame:
    """The same pairs by the cell-pair index: super edges between the cells around both ends, then the exact test."""
    index = state.index_super_edges(super_edges, clusters, levels)
    ends = index.select("level", F.col("c_lo").alias("a"), F.col("c_hi").alias("b"), F.col("lo_gx").alias("agx"), F.col("lo_gy").alias("agy"), F.col("hi_gx").alias("bgx"), F.col("hi_gy").alias("bgy"))
    ends = ends.unionByName(index.select("level", F.col("c_hi").alias("a"), F.col("c_lo").alias("b"), F.col("hi_gx").alias("agx"), F.col("hi_gy").alias("agy"), F.col("lo_gx").alias("bgx"), F.col("lo_gy").alias("bgy")))
    # an edge goes to the cells around its one end, a super edge to those around its other: 9 rows of each, not 81 of one
    around = lambda c: F.explode(F.sequence(c - 1, c + 1))
    e = long_edges.withColumns({name: cell_of(v, F.col("rho")) for name, v in (("agx", "x1"), ("agy", "y1"), ("bgx", "x2"), ("bgy", "y2"))})
    for name in ("agx", "agy"):
        e = e.withColumn(name, around(F.col(name)))
    for name in ("bgx", "bgy"):
        ends = ends.withColumn(name, around(F.col(name)))
    hit = e.hint("merge").join(ends, ["level", "agx", "agy", "bgx", "bgy"])
    c = common.centres(clusters)
    hit = hit.join(c.select("level", F.col("cluster_id").alias("a"), F.col("cx").alias("ax"), F.col("cy").alias("ay")), ["level", "a"]).join(c.select("level", F.col("cluster_id").alias("b"), F.col("cx").alias("bx"), F.col("cy").alias("by")), ["level", "b"])
    da, db, r2 = dist2("x1", "y1", "ax", "ay"), dist2("x2", "y2", "bx", "by"), F.col("rho") * F.col("rho")
    hit = hit.filter((da <= r2) & (db <= r2))
    return hit.select("level", "edge_id", F.col("a").alias("c_l"), F.col("b").alias("c_r"), (da + db).alias("score"), F.least("a", "b").alias("c_lo"), F.greatest("a", "b").alias("c_hi"))


def elect_super_edges(pairs: DataFrame, proposed: DataFrame, existing: DataFrame, max_rounds: int | None = None, few: int = FEW) -> DataFrame:
    """Super edges that a batch creates: level, c_lo, c_hi, maker (edge id).

    pairs: candidate pairs.  proposed: level, edge_id, c_lo, c_hi (nearest pair of each edge, without loops).
    In edge-id order an edge makes its nearest pair unless one of its candidate pairs exists already.
    """
    held = pairs.select("level", "edge_id", "c_lo", "c_hi")
    followers = held.join(existing.select("level", "c_lo", "c_hi"), ["level", "c_lo", "c_hi"], "left_semi").select("level", "edge_id").distinct()
    open_ = materialize(proposed.join(followers, ["level", "edge_id"], "left_anti").select("level", "edge_id", "c_lo", "c_hi"), "elect-open", plain=True)
    made = None
    for _ in rounds(max_rounds, "the election of super edges"):
        left = open_.count()
        if not left:
            break
        if left <= few and max_rounds is None:
            mine = held.join(open_.select("level", "edge_id"), ["level", "edge_id"], "left_semi")
            new = materialize(open_.groupBy("level").cogroup(mine.groupBy("level")).applyInPandas(_scan_pairs, open_.schema), "elect-new", plain=True)
            makers = new.select("level", "c_lo", "c_hi", F.col("edge_id").alias("maker"))
            made = makers if made is None else made.unionByName(makers)
            break
        earliest = open_.groupBy("level", "c_lo", "c_hi").agg(F.min("edge_id").alias("earliest"))
        mine = held.join(open_.select("level", "edge_id"), ["level", "edge_id"], "left_semi")
        threat = mine.join(earliest, ["level", "c_lo", "c_hi"]).groupBy("level", "edge_id").agg(F.min("earliest").alias("earliest"))
        new = materialize(open_.join(threat.filter("earliest = edge_id").select("level", "edge_id"), ["level", "edge_id"], "left_semi"), "elect-new", plain=True)
        makers = new.select("level", "c_lo", "c_hi", F.col("edge_id").alias("maker"))
        made = makers if made is None else made.unionByName(makers)
        covered = mine.join(makers, ["level", "c_lo", "c_hi"]).filter("maker <= edge_id").select("level", "edge_id").distinct()
        open_ = materialize(open_.join(covered, ["level", "edge_id"], "left_anti"), "elect-open", plain=True)
    empty = held.limit(0).withColumnRenamed("edge_id", "maker").select("level", "c_lo", "c_hi", "maker")
    return empty if made is None else made


def edge_aware_round(batch: DataFrame, clusters: DataFrame, super_edges: DataFrame, levels: DataFrame, match: str = "cell_pair", elect: bool = True) -> DataFrame:
    """One row per edge and level: level, edge_id, c_l, c_r, how in short, matched, nearest, absorbed.

    match: "all_pairs" or "cell_pair", two ways to the same pairs.  With ``elect`` edges also match super edges
    that earlier edges of the same batch create (as in a sequential scan); without, only the snapshot's.
    """
    _, long_edges, cands, founders = _placed(batch, clusters, levels)
    best = materialize(common.nearest_of(cands), "round-nearest", plain=True)
    nearest = _pair(best)
    existing = super_edges.select("level", "c_lo", "c_hi")
    if elect:
        pairs = materialize(pair_candidates(cands), "round-pairs", plain=True)
        proposed = nearest.filter("c_l <> c_r").select("level", "edge_id", F.least("c_l", "c_r").alias("c_lo"), F.greatest("c_l", "c_r").alias("c_hi"))
        # an edge whose own nearest pair is a loop proposes nothing; it may still match
        made = materialize(elect_super_edges(pairs, proposed, existing), "round-made", plain=True)
        new = pairs.join(made, ["level", "c_lo", "c_hi"]).filter("maker <= edge_id")
        own = F.col("maker") == F.col("edge_id")
        new = new.select("level", "edge_id", "c_l", "c_r", "score", F.when(own, 1).otherwise(0).alias("late"))
    if match == "all_pairs":
        old = (pairs if elect else pair_candidates(cands)).join(existing, ["level", "c_lo", "c_hi"])
    else:
        old = match_cell_pairs(long_edges, existing, clusters, levels)
    hits = old.select("level", "edge_id", "c_l", "c_r", "score", F.lit(0).alias("late"))
    if elect:
        hits = hits.unionByName(new)
    # what an edge makes itself comes after all that it could match
    chosen = hits.groupBy("level", "edge_id").agg(F.min(F.struct("late", "score", F.least("c_l", "c_r").alias("c_lo"), F.greatest("c_l", "c_r").alias("c_hi"), "c_l", "c_r")).alias("h"))
    out = nearest.join(chosen, ["level", "edge_id"], "left")
    matched = F.col("h").isNotNull() & (F.col("h.late") == 0)
    out = out.select("level", "edge_id", F.when(matched, F.col("h.c_l")).otherwise(F.col("c_l")).alias("c_l"), F.when(matched, F.col("h.c_r")).otherwise(F.col("c_r")).alias("c_r"), F.when(matched, "matched").otherwise(_how()).alias("how"))
    return _with_short(out, best)


def cluster_batch(batch: DataFrame, clusters: DataFrame, super_edges: DataFrame, levels: DataFrame, rule: str = "edge_aware", match: str = "cell_pair", batch_no: int = 1, elect: bool = True, rounds: int = 1) -> tuple[DataFrame, DataFrame, DataFrame]:
    """A batch in ``rounds`` sub-batches of doubling size: (assignments, clusters, super edges)."""
    parts = [batch]
    if rounds > 1:
        # sub-batch k holds a share of 2**k in edge-id order, by a quantile of ids rather than a global sort
        shares = [2**k for k in range(rounds)]
        cuts = [sum(shares[: k + 1]) / sum(shares) for k in range(rounds - 1)]
        at = batch.agg(F.percentile_approx("edge_id", cuts, 10_000).alias("q")).first().q or []
        bounds = [None, *at, None]
        parts = [batch.filter((F.lit(True) if lo is None else F.col("edge_id") > lo) & (F.lit(True) if hi is None else F.col("edge_id") <= hi)) for lo, hi in zip(bounds, bounds[1:])]
    done = None
    for part in parts:
        step = nearest_round(part, clusters, levels) if rule == "nearest" else edge_aware_round(part, clusters, super_edges, levels, match, elect)
        step = materialize(step, "batch-assigned", plain=True)
        clusters = materialize(state.apply_cluster_deltas(clusters, state.cluster_deltas(step, part)), "batch-clusters", plain=True)
        super_edges = materialize(state.apply_super_edge_deltas(super_edges, state.fold_super_edges(step, batch_no).select(*super_edges.columns)), "batch-super-edges", plain=True)
        done = step if done is None else done.unionByName(step)
    return done, clusters, super_edges


def cluster_hierarchical(batch: DataFrame, levels: dict[int, float], rule: str = "nearest") -> tuple[DataFrame, DataFrame]:
    """Levels from fine to coarse: the super edges of one level, drawn between its centres, are the next one's edges."""
    spark = batch.sparkSession
    edges, out_c, out_s = batch.select("edge_id", "x1", "y1", "x2", "y2"), None, None
    for z in sorted(levels, reverse=True):
        table = common.levels_table(spark, {z: levels[z]})
        done, c, s = cluster_batch(edges, *common.empty_state(spark), table, rule)
        out_c, out_s = (c, s) if out_c is None else (out_c.unionByName(c), out_s.unionByName(s))
        ctr = common.centres(c)
        lo, hi = ctr.select(F.col("cluster_id").alias("c_lo"), F.col("cx").alias("x1"), F.col("cy").alias("y1")), ctr.select(F.col("cluster_id").alias("c_hi"), F.col("cx").alias("x2"), F.col("cy").alias("y2"))
        # a super edge goes on under the smallest id of the edges in it
        first = done.filter("how <> 'short' AND c_l <> c_r").groupBy(F.least("c_l", "c_r").alias("c_lo"), F.greatest("c_l", "c_r").alias("c_hi")).agg(F.min("edge_id").alias("edge_id"))
        edges = materialize(first.join(lo, "c_lo").join(hi, "c_hi").select("edge_id", "x1", "y1", "x2", "y2"), "hierarchy-edges", plain=True)
    return out_c, out_s
