"""The bundle tree: leaves are edges, inner nodes weighted-average proxies; sums and weights change by signed deltas.

NODE: level, node_id, parent_id, kind (root, inner, replica, leaf), depth, path, sx1, sy1, sx2, sy2, w.
A leaf's id is its edge's (0 < id < 2**56).  A node made over leaves whose smallest id is k in round r is
-(64 k + r), a replica is -(64 k + 63) (or the next lower number that is free), the pseudo-root is 0; ids never depend on partitioning.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ...storage import materialize, rounds
from ..clustering.common import by_level
from .compat import ENDS, compatible_pairs
from .full import oriented
from .small import SmallTree

NODE = "level int, node_id long, parent_id long, kind string, depth int, path array<long>, sx1 double, sy1 double, sx2 double, sy2 double, w long"
SUMS = ["sx1", "sy1", "sx2", "sy2", "w"]
#: Open edges, of all levels, from which on the scan ends the election of groups, and pairs that it may read.
FEW, FEW_PAIRS = 5_000, 1_000_000
COLUMNS = [c.strip().split()[0] for c in NODE.split(", ")]


def leaves_of(edges: DataFrame) -> DataFrame:
    """level, node_id, sums of edges (level, id, x1..y2 [, w]) in left-to-right order."""
    w = F.col("w") if "w" in edges.columns else F.lit(1)
    o = oriented(edges).withColumn("_w", w.cast("long"))
    return o.select("level", F.col("id").alias("node_id"), *[(F.col(c) * F.col("_w")).alias(f"s{c}") for c in ENDS], F.col("_w").alias("w"))


def node_edges(nodes: DataFrame, keep: tuple[str, ...] = ()) -> DataFrame:
    """level, id and ends of each node's edge: sums over weight."""
    return nodes.filter("w <> 0").select("level", F.col("node_id").alias("id"), *[(F.col(f"s{c}") / F.col("w")).alias(c) for c in ENDS], *keep)


def greedy_groups(tops: DataFrame, pairs: DataFrame) -> DataFrame:
    """level, node_id, leader: cliques by a greedy scan in (weight descending, id) order, groups of two or more only.

    A node joins the first group all of whose members are compatible with it.  One group of the scan is a
    level of the tree, which the screen bounds.
    """

    def run(nodes: pd.DataFrame, links: pd.DataFrame) -> pd.DataFrame:
        friends: dict[int, set[int]] = {}
        for a, b in zip(links["a"], links["b"]):
            friends.setdefault(a, set()).add(b)
            friends.setdefault(b, set()).add(a)
        groups: list[list[int]] = []
        of: dict[int, list[int]] = {}
        for r in nodes.sort_values(["w", "node_id"], ascending=[False, True]).itertuples(index=False):
            mine = friends.get(r.node_id)
            if not mine:
                continue
            # only groups with a friend in them can take the node
            order = sorted({g for f in mine for g in of.get(f, ())})
            g = next((g for g in order if mine.issuperset(groups[g])), None)
            if g is None:
                g = len(groups)
                groups.append([])
            groups[g].append(r.node_id)
            of[r.node_id] = [g]
        out = [(int(nodes["level"].iloc[0]), x, g[0]) for g in groups if len(g) > 1 for x in g]
        return pd.DataFrame(out, columns=["level", "node_id", "leader"])

    return tops.select("level", "node_id", "w").groupBy("level").cogroup(pairs.select("level", "a", "b").groupBy("level")).applyInPandas(run, "level int, node_id long, leader long")


def build_tree(edges: DataFrame, delta: float = 0.6, block: bool = True, max_rounds: int = 62) -> DataFrame:
    """Tree of the first batch: group mutually compatible tops, add a parent, repeat until no pair is left."""
    tops = materialize(leaves_of(edges).select("*", F.lit("leaf").alias("kind"), F.col("node_id").alias("low")), "tree-tops")
    done = None
    for r in range(1, max_rounds + 1):
        pairs = materialize(compatible_pairs(node_edges(tops), delta, block, ("level",)), "tree-pairs")
        if pairs.isEmpty():
            break
        if r == max_rounds:
            raise RuntimeError(f"the tree still has compatible tops after {max_rounds - 1} rounds")
        groups = materialize(greedy_groups(tops, pairs), "tree-groups")
        members = tops.join(groups, ["level", "node_id"])
        parents = members.groupBy("level", "leader").agg(*[F.sum(c).alias(c) for c in SUMS], F.min("low").alias("low"))
        parents = materialize(parents.withColumn("parent_id", -(F.col("low") * 64 + r)), "tree-parents")
        placed = members.join(parents.select("level", "leader", "parent_id"), ["level", "leader"]).select("level", "node_id", "parent_id", "kind", *SUMS)
        done = placed if done is None else done.unionByName(placed)
        rest = tops.join(groups, ["level", "node_id"], "left_anti")
        tops = materialize(rest.unionByName(parents.select("level", F.col("parent_id").alias("node_id"), *SUMS, F.lit("inner").alias("kind"), "low")), "tree-tops")
    lone = tops.filter("kind = 'leaf'")
    replicas = lone.select("level", (-(F.col("low") * 64 + 63)).alias("node_id"), F.lit(0).cast("long").alias("parent_id"), F.lit("replica").alias("kind"), *SUMS)
    under = lone.select("level", "node_id", (-(F.col("low") * 64 + 63)).alias("parent_id"), "kind", *SUMS)
    inner = tops.filter("kind <> 'leaf'").select("level", "node_id", F.lit(0).cast("long").alias("parent_id"), "kind", *SUMS)
    flat = replicas.unionByName(under).unionByName(inner)
    flat = materialize(flat if done is None else flat.unionByName(done), "tree-flat")
    return with_paths(flat)


def with_paths(flat: DataFrame) -> DataFrame:
    """Adds the pseudo-root, depths and paths from the root.

    A node holds the part of its path below some node above it; a round joins the part of that node, which doubles all parts.
    """
    root = flat.filter("parent_id = 0").groupBy("level").agg(*[F.sum(c).alias(c) for c in SUMS])
    root = root.select("level", F.lit(0).cast("long").alias("node_id"), F.lit(None).cast("long").alias("parent_id"), F.lit("root").alias("kind"), F.lit(0).alias("depth"), F.array(F.lit(0).cast("long")).alias("path"), *SUMS)
    parts = flat.select("level", "node_id", F.col("parent_id").alias("above"), F.array("node_id").alias("part"))
    for _ in rounds(64, "the search for paths"):
        up = parts.select("level", F.col("node_id").alias("above"), F.col("above").alias("_above"), F.col("part").alias("_part"))
        grown = parts.join(up, ["level", "above"], "left")
        parts = materialize(grown.select("level", "node_id", F.coalesce("_above", "above").alias("above"), F.when(F.col("_part").isNull(), F.col("part")).otherwise(F.concat("_part", "part")).alias("part")), "tree-paths")
        if parts.filter("above <> 0").isEmpty():
            break
    placed = flat.join(parts, ["level", "node_id"]).select("level", "node_id", "parent_id", "kind", F.size("part").alias("depth"), F.concat(F.array(F.lit(0).cast("long")), "part").alias("path"), *SUMS)
    return materialize(root.unionByName(placed).select(*COLUMNS), "tree")


def empty_tree(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame([], NODE)


def descend(tree: DataFrame, leaves: DataFrame, delta: float, descent: str = "best") -> DataFrame:
    """level, id, parent_id: the deepest compatible non-leaf node of each new edge (edges without one are missing).

    best: into the most compatible child each time.  deepest: all compatible branches, then depth,
    compatibility and id decide.  A whole tree level is one equi-join on the parent.
    """
    inner = node_edges(tree.filter("kind IN ('inner', 'replica')"), ("parent_id", "depth"))
    inner = inner.select("level", F.col("parent_id").alias("at"), F.col("id").alias("child"), "depth", *[F.col(c).alias(f"c_{c}") for c in ENDS])
    from ...functions.geometry import compat

    front = leaves.select("level", "id", *ENDS, F.lit(0).cast("long").alias("at"))
    reached = None
    while True:
        ce = compat(tuple(f"c_{c}" for c in ENDS), ENDS)
        step = front.join(inner, ["level", "at"]).withColumn("ce", F.round(ce, 9)).filter(F.col("ce") >= delta)
        if descent == "best":
            step = step.groupBy("level", "id").agg(F.max(F.struct("ce", (-F.col("child")).alias("neg"), "child", "depth", *ENDS)).alias("s")).select("level", "id", *[F.col(f"s.{c}").alias(c) for c in (*ENDS, "child", "depth", "ce")])
        step = materialize(step.select("level", "id", *ENDS, F.col("child").alias("at"), "depth", "ce"), "descend")
        if step.isEmpty():
            break
        reached = step if reached is None else reached.unionByName(step)
        front = step.drop("depth", "ce")
    if reached is None:
        return leaves.select("level", "id", F.lit(0).cast("long").alias("parent_id")).limit(0)
    best = reached.groupBy("level", "id").agg(F.max(F.struct("depth", "ce", (-F.col("at")).alias("neg"), "at")).alias("b"))
    return best.select("level", "id", F.col("b.at").alias("parent_id"))


def _scan_groups(open_: pd.DataFrame, pairs: pd.DataFrame) -> pd.DataFrame:
    """Founders of one level by the scan in id order."""
    earlier: dict[int, list[int]] = {}
    for a, b in zip(pairs["a"].tolist(), pairs["b"].tolist()):
        earlier.setdefault(b, []).append(a)
    found: set[int] = set()
    for i in sorted(open_["id"].tolist()):
        if not any(a in found for a in earlier.get(i, ())):
            found.add(i)
    return open_[open_["id"].isin(list(found))]


def seed_groups(lonely: DataFrame, delta: float, block: bool = True, max_rounds: int | None = None, few: int = FEW) -> DataFrame:
    """level, id, founder: first-come election among edges that fit nowhere.

    In id order an edge founds a replica unless an earlier founder is compatible; followers join the most
    compatible earlier founder.  When few edges are open the scan itself ends the election.
    """
    pairs = materialize(compatible_pairs(lonely.select("level", "id", *ENDS), delta, block, ("level",)), "seed-pairs")
    open_ = materialize(lonely.select("level", "id"), "seed-open")
    founders = None
    for _ in rounds(max_rounds, "the election of groups"):
        left = open_.count()
        if not left:
            break
        live = pairs.join(open_.withColumnRenamed("id", "a"), ["level", "a"], "left_semi").join(open_.withColumnRenamed("id", "b"), ["level", "b"], "left_semi")
        if left <= few and max_rounds is None and live.count() <= FEW_PAIRS:
            new = materialize(open_.groupBy("level").cogroup(live.select("level", "a", "b").groupBy("level")).applyInPandas(_scan_groups, open_.schema), "seed-new")
            founders = new if founders is None else founders.unionByName(new)
            break
        blocked = live.select("level", F.col("b").alias("id")).distinct()
        new = materialize(open_.join(blocked, ["level", "id"], "left_anti"), "seed-new")
        founders = new if founders is None else founders.unionByName(new)
        covered = pairs.join(new.withColumnRenamed("id", "a"), ["level", "a"], "left_semi").select("level", F.col("b").alias("id"))
        open_ = materialize(open_.join(new.unionByName(covered).distinct(), ["level", "id"], "left_anti"), "seed-open")
    if founders is None:
        return lonely.select("level", "id", F.col("id").alias("founder")).limit(0)
    follow = pairs.join(founders.withColumnRenamed("id", "a"), ["level", "a"], "left_semi").join(founders.withColumnRenamed("id", "b"), ["level", "b"], "left_anti")
    follow = follow.groupBy("level", F.col("b").alias("id")).agg(F.max(F.struct(F.round("ce", 9).alias("ce"), (-F.col("a")).alias("neg"), F.col("a").alias("founder"))).alias("f")).select("level", "id", F.col("f.founder").alias("founder"))
    return founders.select("level", "id", F.col("id").alias("founder")).unionByName(follow)


def apply_tree_deltas(tree: DataFrame, deltas: DataFrame) -> DataFrame:
    """Adds signed sums (level, node_id, sums) to nodes; nodes whose weight falls to 0 vanish, but not the root."""
    total = deltas.groupBy("level", "node_id").agg(*[F.sum(c).alias(f"d_{c}") for c in SUMS])
    joined = tree.join(total, ["level", "node_id"], "left")
    zero = F.lit(0)
    out = joined.withColumns({c: F.col(c) + F.coalesce(f"d_{c}", zero) for c in SUMS})
    return out.filter("w <> 0 OR kind = 'root'").select(*COLUMNS)


def _path_deltas(rows: DataFrame, sign: int) -> DataFrame:
    """Deltas of leaves on all their ancestors (partial sums combine hot ancestors before the shuffle)."""
    above = rows.select("level", F.explode(F.slice("path", 1, F.size("path") - 1)).alias("node_id"), *[(F.col(c) * sign).alias(c) for c in SUMS])
    return above.groupBy("level", "node_id").agg(*[F.sum(c).alias(c) for c in SUMS])


# --- small trees in one task a level: the exact sequential rules -----------------------------------------


def insert_fold(tree: DataFrame, edges: DataFrame, delta: float = 0.6, **options) -> DataFrame:
    """The tree with new edges inserted one by one in id order; one job, one group per level.

    options: strict, max_children, max_depth of :class:`SmallTree`.
    """
    new = oriented(edges).select("level", "id", *ENDS, (F.col("w") if "w" in edges.columns else F.lit(1)).cast("double").alias("w"))

    def run(rows: pd.DataFrame, nodes: pd.DataFrame) -> pd.DataFrame:
        small = SmallTree(delta, **options)
        small.load([tuple(r) for r in nodes[["node_id", "parent_id", "kind", *SUMS]].itertuples(index=False)])
        for r in rows.sort_values("id").itertuples(index=False):
            small.insert(int(r.id), np.array([r.x1, r.y1, r.x2, r.y2]), r.w)
        return _node_frame(int((rows if len(rows) else nodes)["level"].iloc[0]), small)

    held = by_level(tree.filter("kind <> 'root'"))  # without the root no parent is null, and ids stay integers
    return by_level(new).groupBy("level").cogroup(held.groupBy("level")).applyInPandas(run, NODE)


def _node_frame(level: int, small: SmallTree) -> pd.DataFrame:
    out = small.rows()
    frame = pd.DataFrame([(level, *r) for r in out], columns=COLUMNS)
    frame["parent_id"] = pd.array([r[1] for r in out], dtype="Int64")  # never by way of floats
    return frame


def build_fold(edges: DataFrame, delta: float = 0.6, **options) -> DataFrame:
    """The tree of a small first batch: the rounds of :func:`build_tree` in one job, one group per level."""
    new = oriented(edges).select("level", "id", *ENDS, (F.col("w") if "w" in edges.columns else F.lit(1)).cast("double").alias("w"))

    def run(rows: pd.DataFrame) -> pd.DataFrame:
        rows = rows.sort_values("id")
        small = SmallTree(delta, **options)
        small.build(rows["id"].astype("int64").tolist(), rows[list(ENDS)].to_numpy(float), rows["w"].to_numpy(float))
        return _node_frame(int(rows["level"].iloc[0]), small)

    return materialize(by_level(new).groupBy("level").applyInPandas(run, NODE), "tree")


def insert_edges(tree: DataFrame, edges: DataFrame, delta: float = 0.6, descent: str = "best", mode: str = "bulk", block: bool = True) -> DataFrame:
    """Tree with the batch's edges inserted.  edges: level, id, x1..y2 [, w].

    bulk: all edges descend against the tree as it was; fold: one edge after the other in id order, in one task a
    level (batches and trees of the sizes that progressive slices have).
    """
    if mode == "fold":
        return materialize(insert_fold(tree, edges, delta), "tree")
    new = oriented(edges)
    leaves = leaves_of(edges)
    if tree.isEmpty():
        tree = materialize(leaves.select("level").distinct().select("level", F.lit(0).cast("long").alias("node_id"), F.lit(None).cast("long").alias("parent_id"), F.lit("root").alias("kind"), F.lit(0).alias("depth"), F.array(F.lit(0).cast("long")).alias("path"), *[F.lit(0.0).alias(c) for c in SUMS[:4]], F.lit(0).cast("long").alias("w")), "tree-root")
    home = materialize(descend(tree, new, delta, descent), "insert-home")
    lonely = materialize(new.join(home, ["level", "id"], "left_anti").select("level", "id", *ENDS), "insert-lonely")
    seeds = materialize(seed_groups(lonely, delta, block), "insert-seeds")
    # an edge's earlier replica may still hold other leaves: a new one takes the highest number that is free
    used = tree.filter("node_id < 0").select("level", F.shiftright(-F.col("node_id"), 6).alias("founder"), F.pmod(-F.col("node_id"), F.lit(64)).cast("int").alias("turn"))
    used = used.join(seeds.select("level", "founder").distinct(), ["level", "founder"]).groupBy("level", "founder").agg(F.collect_set("turn").alias("used"))
    free = F.array_except(F.sequence(F.lit(63), F.lit(32), F.lit(-1)), F.coalesce("used", F.array().cast("array<int>")))
    turn = F.when(F.size(free) > 0, F.get(free, F.lit(0))).otherwise(F.raise_error(F.lit("an edge has too many replicas")).cast("int"))
    seeds = materialize(seeds.join(used, ["level", "founder"], "left").select("level", "id", "founder", (-(F.col("founder") * 64 + turn)).alias("parent_id")), "insert-replicas")
    at_seed = seeds.select("level", "id", "parent_id")
    replicas = seeds.filter("id = founder").select("level", F.col("parent_id").alias("node_id"), F.lit(0).cast("long").alias("parent_id"), F.lit("replica").alias("kind"), F.lit(1).alias("depth"))
    replicas = replicas.withColumn("path", F.array(F.lit(0).cast("long"), "node_id")).select("*", *[F.lit(0.0).alias(c) for c in SUMS[:4]], F.lit(0).cast("long").alias("w"))
    grown = materialize(tree.unionByName(replicas.select(*COLUMNS)), "insert-grown")
    placed = leaves.join(home.unionByName(at_seed).withColumnRenamed("id", "node_id"), ["level", "node_id"])
    up = grown.select("level", F.col("node_id").alias("parent_id"), F.col("path").alias("_up"), F.col("depth").alias("_d"))
    placed = placed.join(up, ["level", "parent_id"]).select("level", "node_id", "parent_id", F.lit("leaf").alias("kind"), (F.col("_d") + 1).alias("depth"), F.concat("_up", F.array("node_id")).alias("path"), *SUMS)
    placed = materialize(placed, "insert-leaves")
    return materialize(apply_tree_deltas(grown, _path_deltas(placed, 1)).unionByName(placed.select(*COLUMNS)), "tree")


def delete_edges(tree: DataFrame, refs: DataFrame) -> DataFrame:
    """Tree without the leaves of ``refs`` (level, id): found by pointer, subtracted upward; emptied ancestors go."""
    keys = refs.select("level", F.col("id").alias("node_id")).distinct()
    gone = materialize(tree.filter("kind = 'leaf'").join(keys, ["level", "node_id"], "left_semi"), "delete-leaves")
    rest = tree.join(gone.select("level", "node_id"), ["level", "node_id"], "left_anti")
    return materialize(apply_tree_deltas(rest, _path_deltas(gone, -1)), "tree")


def move_edges(tree: DataFrame, edges: DataFrame, delta: float = 0.6, **options) -> DataFrame:
    """Deletes the edges' old versions, then inserts the new ones; nodes are never changed in place."""
    return insert_edges(delete_edges(tree, edges.select("level", "id")), edges, delta, **options)


def compact_tree(tree: DataFrame, max_nodes: int, delta: float = 0.6) -> tuple[DataFrame, DataFrame]:
    """(tree, merged): at most ``max_nodes`` (3 or more) nodes a level, by merging the closest siblings again and again.

    Leaves are merged first, into leaves that carry the sum of their weights; ``merged`` (level, id, into) names
    the leaf that stands for each one that is gone.  A level is one group.
    """

    def run(rows: pd.DataFrame) -> pd.DataFrame:
        small = SmallTree(delta)
        small.load([tuple(r) for r in rows[["node_id", "parent_id", "kind", *SUMS]].itertuples(index=False)])
        level, into = int(rows["level"].iloc[0]), small.compact(max_nodes)
        out = _node_frame(level, small)
        gone = pd.DataFrame([(level, k, v, "merged", 0, [], 0.0, 0.0, 0.0, 0.0, 0) for k, v in into.items()], columns=COLUMNS).astype({"parent_id": "Int64"})
        return pd.concat([out, gone], ignore_index=True) if into else out

    both = materialize(by_level(tree.filter("kind <> 'root'")).groupBy("level").applyInPandas(run, NODE), "tree-compact")
    return both.filter("kind <> 'merged'"), both.filter("kind = 'merged'").select("level", F.col("node_id").alias("id"), F.col("parent_id").alias("into"))


def tree_stats(tree: DataFrame, delta: float = 0.6) -> DataFrame:
    """Per level: nodes, leaves, depth, tops, largest fan-out, weight error, children that no longer fit their parent."""
    from ...functions.geometry import compat

    children = tree.filter("parent_id IS NOT NULL").groupBy("level", F.col("parent_id").alias("node_id")).agg(F.count(F.lit(1)).alias("fan"), F.sum("w").alias("below"))
    shape = tree.join(children, ["level", "node_id"], "left")
    edge, up = node_edges(tree.filter("parent_id <> 0"), ("parent_id",)), node_edges(tree.filter("kind <> 'leaf'")).select("level", F.col("id").alias("parent_id"), *[F.col(c).alias(f"p_{c}") for c in ENDS])
    drift = edge.join(up, ["level", "parent_id"]).groupBy("level").agg(F.sum((F.round(compat(ENDS, tuple(f"p_{c}" for c in ENDS)), 9) < delta).cast("long")).alias("unfit"))
    out = shape.groupBy("level").agg(
        F.count(F.lit(1)).alias("nodes"), F.sum((F.col("kind") == "leaf").cast("long")).alias("leaves"), F.max("depth").alias("depth"), F.sum((F.col("depth") == 1).cast("long")).alias("tops"),
        F.max("fan").alias("largest_fan"), F.sum(F.when(F.col("kind") != "leaf", F.abs(F.col("w") - F.coalesce("below", F.lit(0)))).otherwise(0)).alias("weight_error"),
    )
    return out.join(drift, "level", "left").withColumn("unfit", F.coalesce("unfit", F.lit(0)))
