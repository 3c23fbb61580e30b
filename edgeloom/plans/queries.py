"""Named queries: one for each method, variant, baseline, measure and workload.  Each takes (spark, sf_dir)."""

from __future__ import annotations

from collections.abc import Callable
from datetime import datetime

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import geometry as g
from ..functions import registered
from ..functions.text import has_token
from ..operators import integration
from ..operators.bundling import full, incremental, tree
from ..operators.bundling.compat import ENDS, compatible_pairs
from ..operators.clustering import bulk, common, fold, grid, state
from ..operators.request import Request, RhythmSlicer, assert_partition, assign_batches, fixed_slices, rhythm_slices, run_request, selectivity, slice_predicate, spanned_slices
from ..sources import networks, store
from ..storage import materialize, scratch_path
from ..streaming import batches
from . import measures as ms

T0, T1, SPLIT = datetime(1995, 1, 1), datetime(2001, 9, 1), datetime(1998, 1, 1)
BOX = (-124.5, 36.5, -70.125, 45.0)
RUNNING = Request(("red",), t_lo=datetime(1995, 1, 1), t_hi=datetime(1996, 1, 1), box=BOX)
RED_BOLT = Request(("red", "bolt"))
DELTA = 0.6
QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}


def query(f: Callable[[SparkSession, str], DataFrame]) -> Callable[[SparkSession, str], DataFrame]:
    QUERIES[f.__name__] = f
    return f


def _trade(spark: SparkSession, sf_dir: str, request: Request = RED_BOLT) -> DataFrame:
    return run_request(networks.trade_edges(spark, sf_dir), request)


def _levels(spark: SparkSession, *zs: int) -> DataFrame:
    return common.levels_table(spark, {z: 64.0 / 2**z for z in zs or range(3, 8)})


def _halves(spark: SparkSession, sf_dir: str, request: Request = Request(("red",))) -> tuple[DataFrame, DataFrame]:
    """The first and the second slice of a request."""
    e = materialize(_trade(spark, sf_dir, request), "halves")
    return e.filter(slice_predicate("t", T0, SPLIT)), e.filter(slice_predicate("t", SPLIT, T1))


def _drawn(spark: SparkSession, sf_dir: str, *zs: int) -> DataFrame:
    """Super edges of the first slice between grid means, at their centres."""
    clusters, super_edges = grid.grid_state(_halves(spark, sf_dir)[0], _levels(spark, *zs))
    return integration.drawn_at_centres(super_edges, clusters)


def _few(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Super edges of one level as edges to bundle: id (packed pair of cells), ends."""
    clusters, super_edges = grid.grid_state(_trade(spark, sf_dir), _levels(spark, 5))
    d = integration.drawn_at_centres(super_edges, clusters)
    # every reader joins these edges with themselves, so they are written once instead of clustered per side
    return materialize(d.select(F.lit(5).alias("level"), _packed(), *ENDS), "few-edges")


def _packed() -> F.Column:
    """Id of a super edge between two cells."""
    cell = lambda c: F.pmod(F.floor(F.col(c) / 1_000_000), F.lit(10_000)) * 10_000 + F.pmod(F.col(c), F.lit(10_000))
    return (cell("c_lo") * 100_000_000 + cell("c_hi")).cast("long").alias("id")


# --- requests, slices, progressive order --------------------------------------------------------------


@query
def req_keyword_time_box(spark, sf_dir):
    return _trade(spark, sf_dir, RUNNING).select("edge_id", "x1", "y1", "x2", "y2")


@query
def req_multi_keyword(spark, sf_dir):
    return _trade(spark, sf_dir, Request(("red", "bolt", "gear"), "any")).select("edge_id", "from_id", "to_id")


@query
def req_id_range(spark, sf_dir):
    return run_request(networks.event_edges(spark, sf_dir), Request(ids=(100, 700))).select("edge_id", "from_id", "x1", "y1")


@query
def req_attributes(spark, sf_dir):
    extra = Request(("red", "bolt"), extra=("p_type LIKE '%ECONOMY%' OR p_brand = 'Brand#17'",))
    return run_request(networks.trade_edges(spark, sf_dir), extra, ("p_brand", "p_type")).select("edge_id", "p_brand", "p_type")


@query
def req_mini_query(spark, sf_dir):
    e = networks.trade_edges(spark, sf_dir).filter(slice_predicate("t", datetime(1995, 8, 1), datetime(1995, 8, 6)))
    return run_request(e, RUNNING).select("edge_id", "t")


def _edges(name: str) -> Callable[[SparkSession, str], DataFrame]:
    return lambda spark, sf_dir: networks.NETWORKS[name](spark, sf_dir).select("edge_id", "from_id", "to_id", "x1", "y1", "x2", "y2", "t", "text")


for _name, _net in (("edges_trade", "trade"), ("edges_chain_events", "events"), ("edges_replies", "replies"), ("edges_knn", "neighbours"), ("edges_copies", "copies")):
    QUERIES[_name] = _edges(_net)


@query
def slices_fixed(spark, sf_dir):
    """Slices over the months in which orders were placed."""
    orders = networks.table(spark, sf_dir, "orders").select(F.col("o_orderdate").alias("t"))
    return spanned_slices(orders, "2 months").select(F.col("batch_no").cast("long").alias("batch_no"), "lo", "hi")


@query
def slices_fixed_batches(spark, sf_dir):
    e = _trade(spark, sf_dir, Request(("red",)))
    return assign_batches(e, fixed_slices(spark, T0, T1, "2 months")).groupBy(F.col("batch_no").cast("long").alias("batch_no")).agg(F.count(F.lit(1)).alias("edges"), F.min("edge_id").alias("first_edge"))


@query
def slices_partition_check(spark, sf_dir):
    e = networks.trade_edges(spark, sf_dir)
    bad = assert_partition(e, RUNNING, fixed_slices(spark, datetime(1995, 1, 1), datetime(1996, 1, 1), "5 days"))
    return bad.agg(F.count(F.lit(1)).alias("wrong")).crossJoin(run_request(e, RUNNING).agg(F.count(F.lit(1)).alias("edges")))


@query
def slices_rhythm_rows(spark, sf_dir):
    e = materialize(_trade(spark, sf_dir, Request(("red",))).select("edge_id", "from_id", "to_id", "x1", "y1", "x2", "y2", "t"), "rhythm")
    slicer = RhythmSlicer(T0, T1, rhythm=400.0, w0=30 * 86400)
    rows = [(k, lo, hi, int(c)) for k, lo, hi, c in rhythm_slices(e, Request(), slicer)]
    return spark.createDataFrame(rows, "batch_no long, lo timestamp_ntz, hi timestamp_ntz, edges long")


@query
def token_postings(spark, sf_dir):
    return store.token_postings(networks.trade_edges(spark, sf_dir))


@query
def token_lookup(spark, sf_dir):
    e = networks.trade_edges(spark, sf_dir)
    return store.lookup(e, store.token_postings(e), "bolt").select("edge_id", "text")


@query
def network_store(spark, sf_dir):
    """Written by day and sorted in space, then read back with a time and a box filter."""
    path = scratch_path(spark, "network")
    store.write_network(networks.trade_edges(spark, sf_dir), path, unit="month")
    return run_request(store.read_network(spark, path), RUNNING).select("edge_id", "x1", "y1")


@query
def selectivity_keywords(spark, sf_dir):
    e = networks.trade_edges(spark, sf_dir)
    tests = {"red": Request(("red",)), "red bolt": Request(("red", "bolt")), "any of three": Request(("red", "bolt", "gear"), "any")}
    out = None
    for name, r in tests.items():
        row = selectivity(e, r.to_column()).withColumn("keywords", F.lit(name))
        out = row if out is None else out.unionByName(row)
    return out


@query
def batch_running_total(spark, sf_dir):
    per = assign_batches(_trade(spark, sf_dir), fixed_slices(spark, T0, T1, "6 months")).groupBy(F.col("batch_no").cast("long").alias("batch_no")).agg(F.count(F.lit(1)).alias("edges"))
    return per.withColumn("so_far", F.sum("edges").over(Window.orderBy("batch_no").rowsBetween(Window.unboundedPreceding, 0)))


@query
def network_summary(spark, sf_dir):
    out = None
    for name in ("trade", "events", "replies"):
        e = networks.NETWORKS[name](spark, sf_dir)
        row = ms.network_stats(e).drop("approx_sources").withColumn("network", F.lit(name))
        out = row if out is None else out.unionByName(row)
    return out


# --- clustering ---------------------------------------------------------------------------------------


@query
def short_edges(spark, sf_dir):
    points, _ = common.split_short(common.expand_levels(_trade(spark, sf_dir, Request(("red",))), _levels(spark)))
    return points.select("level", "edge_id", "x", "y")


def _candidates(spark, sf_dir, brute: bool) -> DataFrame:
    first, second = _halves(spark, sf_dir, RED_BOLT)
    levels = _levels(spark, 4, 5)
    clusters, _ = grid.grid_state(first, levels)
    _, long_edges = common.split_short(common.expand_levels(second, levels))
    ends, centres = common.vertices(long_edges), common.centres(clusters)
    if brute:
        c = centres.withColumnRenamed("level", "_l")
        found = ends.join(F.broadcast(c), (F.col("level") == F.col("_l")) & (g.dist2("x", "y", "cx", "cy") <= F.col("rho") * F.col("rho"))).withColumn("d2", g.dist2("x", "y", "cx", "cy"))
    else:
        found = common.candidates(ends, centres)
    return found.select("level", "edge_id", "side", "cluster_id", F.round("d2", 6).alias("d2"))


@query
def candidates_grid(spark, sf_dir):
    return _candidates(spark, sf_dir, False)


@query
def candidates_brute(spark, sf_dir):
    return _candidates(spark, sf_dir, True)


@query
def nearest_candidates(spark, sf_dir):
    first, second = _halves(spark, sf_dir, RED_BOLT)
    levels = _levels(spark, 4, 5)
    clusters, _ = grid.grid_state(first, levels)
    _, long_edges = common.split_short(common.expand_levels(second, levels))
    return common.nearest_of(common.candidates(common.vertices(long_edges), common.centres(clusters))).select("level", "edge_id", "side", "cluster_id")


def _matches(spark, sf_dir, match: str) -> DataFrame:
    first, second = _halves(spark, sf_dir, RED_BOLT)
    levels = _levels(spark, 4, 5)
    clusters, super_edges = grid.grid_state(first, levels)
    _, long_edges = common.split_short(common.expand_levels(second, levels))
    if match == "all_pairs":
        hits = bulk.match_all_pairs(common.candidates(common.vertices(long_edges), common.centres(clusters)), super_edges)
    else:
        hits = bulk.match_cell_pairs(long_edges, super_edges, clusters, levels)
    best = hits.groupBy("level", "edge_id").agg(F.min(F.struct(F.round("score", 9).alias("score"), "c_lo", "c_hi", "c_l", "c_r")).alias("h"))
    return best.select("level", "edge_id", "h.c_l", "h.c_r")


@query
def edge_aware_match_pairs(spark, sf_dir):
    return _matches(spark, sf_dir, "all_pairs")


@query
def edge_aware_match_cells(spark, sf_dir):
    return _matches(spark, sf_dir, "cell_pair")


def _round(rule: str, match: str = "cell_pair") -> Callable[[SparkSession, str], DataFrame]:
    def run(spark, sf_dir):
        e = materialize(_trade(spark, sf_dir), "round")
        levels = _levels(spark, 4, 5)
        empty = common.empty_state(spark)
        return bulk.nearest_round(e, empty[0], levels) if rule == "nearest" else bulk.edge_aware_round(e, *empty, levels, match)

    return run


QUERIES["nearest_round"] = _round("nearest")
QUERIES["edge_aware_round_pairs"] = _round("edge_aware", "all_pairs")
QUERIES["edge_aware_round_cells"] = _round("edge_aware", "cell_pair")


@query
def founders(spark, sf_dir):
    """Clusters that the ends of the edges found when centres are frozen."""
    e = common.expand_levels(_trade(spark, sf_dir), _levels(spark, 4, 5))
    points, long_edges = common.split_short(e)
    everyone = points.unionByName(common.vertices(long_edges)).withColumn("key", common.vertex_key())
    return bulk.elect_founders(everyone)


def _fold(rule: str) -> Callable[[SparkSession, str], DataFrame]:
    return lambda spark, sf_dir: fold.fold_edges(_trade(spark, sf_dir), _levels(spark, 4, 5), rule)


QUERIES["nearest_fold"] = _fold("nearest")
QUERIES["edge_aware_fold"] = _fold("edge_aware")


@query
def edge_aware_snapshot_round(spark, sf_dir):
    """Ablation: a round without in-round awareness matches only super edges that existed before."""
    first, second = _halves(spark, sf_dir, RED_BOLT)
    levels = _levels(spark, 4, 5)
    # a round reads the state at half a dozen places: written once, not clustered anew at each of them
    clusters, super_edges = (materialize(s, "snapshot", plain=True) for s in grid.grid_state(first, levels))
    out = bulk.edge_aware_round(second, clusters, super_edges, levels, elect=False)
    return out.groupBy("level", "how").agg(F.count(F.lit(1)).alias("edges"))


@query
def super_edges_fold(spark, sf_dir):
    s = state.fold_super_edges(grid.assign_cells(_trade(spark, sf_dir, Request(("red",))), _levels(spark)))
    return s.select("level", "c_lo", "c_hi", "w", "w_fwd", "w_rev")


@query
def cluster_deltas(spark, sf_dir):
    first, second = _halves(spark, sf_dir)
    levels = _levels(spark)
    clusters, _ = grid.grid_state(first, levels)
    return state.apply_cluster_deltas(clusters, state.cluster_deltas(grid.assign_cells(second, levels), second))


@query
def cluster_levels(spark, sf_dir):
    """Edge-aware clustering of all levels in one job: clusters and super edges per level."""
    e = materialize(_trade(spark, sf_dir), "levels")
    _, clusters, super_edges = bulk.cluster_batch(e, *common.empty_state(spark), _levels(spark))
    a = clusters.groupBy("level").agg(F.count(F.lit(1)).alias("clusters"), F.sum("n").alias("ends"))
    return a.join(super_edges.groupBy("level").agg(F.count(F.lit(1)).alias("super_edges"), F.sum("w").alias("raw")), "level")


@query
def cluster_hierarchical(spark, sf_dir):
    clusters, super_edges = bulk.cluster_hierarchical(_trade(spark, sf_dir), common.planar_levels())
    return clusters.groupBy("level").agg(F.count(F.lit(1)).alias("clusters")).join(super_edges.groupBy("level").agg(F.count(F.lit(1)).alias("super_edges")), "level")


@query
def cluster_sub_batches(spark, sf_dir):
    """Doubling sub-batches: fewer stale centres."""
    e = materialize(_trade(spark, sf_dir), "sub")
    out = None
    for rounds in (1, 3):
        _, _, s = bulk.cluster_batch(e, *common.empty_state(spark), _levels(spark, 5), rounds=rounds)
        row = s.groupBy("level").agg(F.count(F.lit(1)).alias("super_edges")).withColumn("rounds", F.lit(rounds))
        out = row if out is None else out.unionByName(row)
    return out


@query
def collapse_pairs(spark, sf_dir):
    e = networks.trade_edges(spark, sf_dir)
    c = grid.collapse_pairs(e, 0.25)
    return c.select("edge_id", "raw", *[F.round(v, 6).alias(v) for v in ENDS])


@query
def mercator(spark, sf_dir):
    x, y = g.to_mercator("x1", "y1")
    lon, lat = g.from_mercator("mx", "my")
    e = networks.trade_edges(spark, sf_dir).select("edge_id", x.alias("mx"), y.alias("my"))
    return e.select("edge_id", F.round("mx", 9).alias("mx"), F.round("my", 9).alias("my"), F.round(lon, 11).alias("lon"), F.round(lat, 11).alias("lat"))


# --- bundling -----------------------------------------------------------------------------------------


@query
def compat_terms(spark, sf_dir):
    e = _few(spark, sf_dir)
    n = e.withColumn("k", F.row_number().over(Window.orderBy("id")))
    nxt = n.select((F.col("k") - 1).alias("k"), F.col("id").alias("id2"), F.col("x1").alias("u1"), F.col("y1").alias("v1"), F.col("x2").alias("u2"), F.col("y2").alias("v2"))
    p, q = ENDS, ("u1", "v1", "u2", "v2")
    return n.join(nxt, "k").select("id", "id2", F.round(g.c_angle(p, q), 6).alias("angle"), F.round(g.c_length(p, q), 6).alias("length"), F.round(g.c_position(p, q), 6).alias("position"), F.round(g.c_visibility(p, q), 6).alias("visibility"), F.round(g.compat(p, q), 6).alias("ce"))


@query
def compat_pairs_blocked(spark, sf_dir):
    return compatible_pairs(_few(spark, sf_dir), DELTA).select("a", "b", F.round("ce", 6).alias("ce"))


@query
def compat_pairs_brute(spark, sf_dir):
    return compatible_pairs(_few(spark, sf_dir), DELTA, block=False).select("a", "b", F.round("ce", 6).alias("ce"))


def _points(df: DataFrame, key: str = "id") -> DataFrame:
    return df.select(key, F.posexplode("pts").alias("i", "p")).select(key, F.col("i").cast("long").alias("i"), F.round("p.x", 6).alias("x"), F.round("p.y", 6).alias("y"))


@query
def subdivide(spark, sf_dir):
    return _points(full.straight(_few(spark, sf_dir), 8))


@query
def force_step_1(spark, sf_dir):
    """One move of springs and electrostatic forces between all compatible edges."""
    return _points(full.bundle_full(_few(spark, sf_dir), DELTA, m=4, iters=1))


@query
def full_bundle_3(spark, sf_dir):
    return _points(full.bundle_full(_few(spark, sf_dir), DELTA, m=4, iters=3))


@query
def full_bundle_cycles(spark, sf_dir):
    return _points(full.bundle_full(_few(spark, sf_dir), DELTA, m=2, iters=3, schedule="cycles", cycles=3)).agg(F.count(F.lit(1)).alias("points"), F.countDistinct("id").alias("curves"))


@query
def full_bundle_weighted(spark, sf_dir):
    e = _few(spark, sf_dir).withColumn("w", F.lit(2))
    return _points(full.bundle_full(e, DELTA, m=4, iters=2, weighted=True))


@query
def naive_incremental(spark, sf_dir):
    seen, new = _two_batches(spark, sf_dir)
    return _points(full.bundle_naive(new, seen, DELTA, m=4, iters=2)).agg(F.count(F.lit(1)).alias("points"), F.countDistinct("id").alias("curves"))


def _pairs_with_proxy(spark, sf_dir) -> DataFrame:
    """Each edge with the average of all edges in the cell of its middle as proxy."""
    e = full.oriented(_few(spark, sf_dir)).withColumns({"gx": g.cell_of((F.col("x1") + F.col("x2")) / 2, 8.0), "gy": g.cell_of((F.col("y1") + F.col("y2")) / 2, 8.0)})
    up = e.groupBy("gx", "gy").agg(*[F.avg(c).alias(f"p_{c}") for c in ENDS], F.count(F.lit(1)).alias("pw"))
    return e.join(up, ["gx", "gy"])


@query
def tree_bundle_5(spark, sf_dir):
    return _points(incremental.with_curves(_pairs_with_proxy(spark, sf_dir), m=4, iters=5))


@query
def tree_bundle_5_unclamped(spark, sf_dir):
    return _points(incremental.with_curves(_pairs_with_proxy(spark, sf_dir), m=4, iters=5, step=0.01, clamp="none"))


@query
def tree_bundle_arrow(spark, sf_dir):
    rows = _pairs_with_proxy(spark, sf_dir).select("id", *ENDS, *incremental.PROXY, "pw")
    return _points(incremental.curves_in_batches(rows, m=4, iters=5))


def _two_batches(spark, sf_dir) -> tuple[DataFrame, DataFrame]:
    first, second = _halves(spark, sf_dir, RED_BOLT)
    levels = _levels(spark, 5)
    out = []
    for half in (first, second):
        clusters, super_edges = grid.grid_state(half, levels)
        out.append(materialize(integration.drawn_at_centres(super_edges, clusters).select("level", _packed(), *ENDS), "tree-batch"))
    a, b = out
    return a, b.join(a.select("id"), "id", "left_anti").select("level", "id", *ENDS)


def _nodes(t: DataFrame) -> DataFrame:
    return t.select("level", "node_id", "parent_id", "kind", "depth", "w", *[F.round(c, 4).alias(c) for c in tree.SUMS[:4]])


@query
def tree_build(spark, sf_dir):
    return _nodes(tree.build_tree(_few(spark, sf_dir), DELTA))


@query
def tree_build_fold(spark, sf_dir):
    return _nodes(tree.build_fold(_few(spark, sf_dir), DELTA))


@query
def tree_parent_edges(spark, sf_dir):
    """Each edge's proxy: its parent's weighted average edge in the tree."""
    p = incremental.proxies(tree.build_fold(_few(spark, sf_dir), DELTA))
    return p.select("id", "pw", *[F.round(f"p_{c}", 5).alias(f"p_{c}") for c in ENDS])


@query
def tree_insert(spark, sf_dir):
    a, b = _two_batches(spark, sf_dir)
    return _nodes(tree.insert_edges(tree.build_tree(a, DELTA), b, DELTA))


@query
def tree_insert_fold(spark, sf_dir):
    a, b = _two_batches(spark, sf_dir)
    return _nodes(tree.insert_edges(tree.build_fold(a, DELTA), b, DELTA, mode="fold"))


@query
def tree_delete(spark, sf_dir):
    """What a batch brought is taken out again: the tree is as it was."""
    a, b = _two_batches(spark, sf_dir)
    return _nodes(tree.delete_edges(tree.insert_edges(tree.build_tree(a, DELTA), b, DELTA), b))


@query
def tree_move(spark, sf_dir):
    a, _ = _two_batches(spark, sf_dir)
    moved = full.oriented(a).withColumn("x1", F.col("x1") + 0.5)
    return _nodes(tree.move_edges(tree.build_tree(a, DELTA), moved, DELTA))


@query
def tree_strict(spark, sf_dir):
    """Strict against relaxed siblings: nodes, splits' effect on fan-out, children that don't fit their parent."""
    a, b = _two_batches(spark, sf_dir)
    first, out = tree.build_fold(a, DELTA), []
    for name, options in (("relaxed", {}), ("strict", {"strict": True}), ("at most 8 children", {"max_children": 8}), ("at most 2 deep", {"max_depth": 2})):
        t = materialize(tree.insert_fold(first, b, DELTA, **options), "tree-variant")
        out.append(tree.tree_stats(t, DELTA).withColumn("variant", F.lit(name)))
    return out[0].unionByName(out[1]).unionByName(out[2]).unionByName(out[3])


@query
def tree_shape(spark, sf_dir):
    a, b = _two_batches(spark, sf_dir)
    return tree.tree_stats(tree.insert_edges(tree.build_tree(a, DELTA), b, DELTA), DELTA)


@query
def tree_compact(spark, sf_dir):
    """At most 200 nodes a level: merged leaves carry the weight of all, and every leaf that is gone has one that stands for it."""
    t, merged = tree.compact_tree(tree.build_fold(_few(spark, sf_dir), DELTA), 200)
    leaves = F.col("kind") == "leaf"
    out = t.groupBy("level").agg((F.count(F.lit(1)) <= 200).alias("within"), F.sum(F.when(leaves, F.col("w"))).alias("w"), F.sum(leaves.cast("long")).alias("left"))
    gone = merged.groupBy("level").agg(F.countDistinct("id").alias("gone"))
    return out.join(gone, "level", "left").select("level", "within", "w", (F.col("left") + F.coalesce("gone", F.lit(0))).alias("known"))


@query
def tree_bundle(spark, sf_dir):
    a, b = _two_batches(spark, sf_dir)
    t, first = incremental.bundle_by_tree(tree.empty_tree(spark), a, DELTA, first=True, m=4, iters=4)
    _, second = incremental.bundle_by_tree(t, b, DELTA, m=4, iters=4)
    return _curve_points(first.unionByName(second))


@query
def tree_bundle_fold(spark, sf_dir):
    a, b = _two_batches(spark, sf_dir)
    t = tree.build_fold(a, DELTA)
    grown = tree.insert_edges(t, b, DELTA, mode="fold")
    return _curve_points(incremental.bundle_incremental(t, a, m=4, iters=4).unionByName(incremental.bundle_incremental(grown, b, m=4, iters=4)))


def _curve_points(curves: DataFrame) -> DataFrame:
    return curves.select("id", F.posexplode("pts").alias("i", "p")).select("id", F.col("i").cast("long").alias("i"), F.round("p.x", 5).alias("x"), F.round("p.y", 5).alias("y"))


@query
def proxy_error(spark, sf_dir):
    """One parent's pull against the pull of all children."""
    e = _few(spark, sf_dir)
    t = tree.build_tree(e, DELTA)
    a = incremental.bundle_incremental(t, m=4, iters=3)
    b = full.bundle_full(e, DELTA, m=4, iters=3).withColumn("level", F.lit(5))
    return incremental.proxy_error(a, b)


# --- integration, layers, viewport ----------------------------------------------------------------------


def _two_states(spark, sf_dir):
    first, second = _halves(spark, sf_dir, RED_BOLT)
    levels = _levels(spark, 4, 5, 6)
    c1, s1 = grid.grid_state(first, levels)
    c2 = state.apply_cluster_deltas(c1, state.cluster_deltas(grid.assign_cells(second, levels), second))
    return levels, c1, s1, c2, integration.drawn_at_centres(s1, c1)


@query
def moved_clusters(spark, sf_dir):
    _, c1, _, c2, _ = _two_states(spark, sf_dir)
    return integration.moved_clusters(c1, c2).select("level", "cluster_id")


@query
def affected_eager(spark, sf_dir):
    _, c1, _, c2, drawn = _two_states(spark, sf_dir)
    return integration.affected_eager(drawn, integration.moved_clusters(c1, c2)).select("level", "c_lo", "c_hi")


@query
def affected_relaxed(spark, sf_dir):
    levels, _, _, c2, drawn = _two_states(spark, sf_dir)
    tight = levels.withColumn("rho", F.col("rho") / 8)
    return integration.affected_relaxed(drawn, c2, tight).select("level", "c_lo", "c_hi")


@query
def layer_ops(spark, sf_dir):
    _, c1, _, c2, drawn = _two_states(spark, sf_dir)
    return integration.layer_ops(integration.affected_eager(drawn, integration.moved_clusters(c1, c2)), 2, "layers", drawn)


@query
def layer_ops_scratch(spark, sf_dir):
    _, _, _, _, drawn = _two_states(spark, sf_dir)
    return integration.layer_ops(drawn.limit(0), 2, "scratch", drawn)


@query
def viewport_zoom(spark, sf_dir):
    return integration.visible(_drawn(spark, sf_dir), 6, (-100.0, 30.0, -80.0, 40.0)).select("level", "c_lo", "c_hi")


@query
def viewport_pan(spark, sf_dir):
    return integration.visible(_drawn(spark, sf_dir), 6, (-90.0, 30.0, -70.0, 40.0)).select("level", "c_lo", "c_hi")


@query
def viewport_clusters(spark, sf_dir):
    clusters, _ = grid.grid_state(_halves(spark, sf_dir)[0], _levels(spark))
    return integration.visible_clusters(clusters, 6, (-100.0, 30.0, -80.0, 40.0)).select("level", "cluster_id")


@query
def raw_layer(spark, sf_dir):
    e = networks.trade_edges(spark, sf_dir).filter(has_token(F.col("text"), ["red", "bolt", "gear"], "any"))
    return integration.raw_layer(e)


# --- measures -----------------------------------------------------------------------------------------


@query
def density_by_level(spark, sf_dir):
    e = _trade(spark, sf_dir, Request(("red",)))
    return ms.density(grid.grid_state(e, _levels(spark))[1], e)


@query
def graph_density(spark, sf_dir):
    clusters, super_edges = grid.grid_state(_trade(spark, sf_dir, Request(("red",))), _levels(spark))
    return ms.graph_density(super_edges, clusters).select("level", "clusters", F.coalesce("edges", F.lit(0)).alias("edges"), "graph_density")


@query
def density_methods(spark, sf_dir):
    """Super edges per level: nearest against edge-aware, by the exact fold, on three networks."""
    out = None
    nets = {"trade": _trade(spark, sf_dir), "events": run_request(networks.event_edges(spark, sf_dir), Request(("click",))), "replies": run_request(networks.reply_edges(spark, sf_dir), Request())}
    for name, e in nets.items():
        e = materialize(e, "density")
        for rule in ("nearest", "edge_aware"):
            s = state.fold_super_edges(fold.fold_edges(e, _levels(spark), rule)).groupBy("level").agg(F.count(F.lit(1)).alias("super_edges"))
            s = s.select("level", "super_edges", F.lit(name).alias("network"), F.lit(rule).alias("method"))
            out = s if out is None else out.unionByName(s)
    return out


@query
def ink(spark, sf_dir):
    return ms.ink(networks.trade_edges(spark, sf_dir))


@query
def white_space(spark, sf_dir):
    return ms.white_space(full.straight(_few(spark, sf_dir), 4), (-124.0, 24.0, -66.0, 48.0), 1.0)


@query
def crossings(spark, sf_dir):
    e = _few(spark, sf_dir)
    return ms.crossings(e)


@query
def faithfulness(spark, sf_dir):
    e = _trade(spark, sf_dir, Request(("red",)))
    levels = _levels(spark)
    return ms.faithfulness(e, grid.grid_state(e, levels)[0], levels)


@query
def work_counters(spark, sf_dir):
    first, second = _halves(spark, sf_dir, RED_BOLT)
    levels = _levels(spark, 4, 5)
    return ms.work_counters(second, grid.grid_state(first, levels)[0], levels)


@query
def rollup_measures(spark, sf_dir):
    m = _sample_measures(spark, sf_dir)
    return ms.total_time(m).select("method", "step", F.round("seconds", 6).alias("seconds"))


def _sample_measures(spark, sf_dir) -> DataFrame:
    """Deterministic work counts in the shape of measured times: edges per batch, by two named methods and steps."""
    b = assign_batches(_trade(spark, sf_dir), fixed_slices(spark, T0, T1, "6 months")).groupBy("batch_no").agg(F.count(F.lit(1)).alias("n"))
    rows = lambda method, step, f: b.select(F.lit("run").alias("run"), F.lit(method).alias("method"), F.lit(-1).alias("level"), F.col("batch_no").cast("int").alias("batch_no"), F.lit(step).alias("step"), F.lit("seconds").alias("metric"), (F.col("n") * f).cast("double").alias("value"))
    return rows("a", "query", 1).unionByName(rows("a", "cluster", 2)).unionByName(rows("b", "query", 1)).unionByName(rows("b", "cluster", 4))


@query
def first_result(spark, sf_dir):
    return ms.first_result(_sample_measures(spark, sf_dir))


@query
def response_times(spark, sf_dir):
    return ms.response_times(_sample_measures(spark, sf_dir), ("cluster",)).select("method", F.round("seconds", 6).alias("seconds"), "batches")


@query
def summary_of_runs(spark, sf_dir):
    return ms.summarise(_sample_measures(spark, sf_dir), ("method", "step")).select("method", "step", F.round("mean", 6).alias("mean"), F.round("sd", 6).alias("sd"), "n")


# --- the in-memory viewer ---------------------------------------------------------------------------------


@query
def viewer_bundle(spark, sf_dir):
    """In-memory viewer stand-in: bundle all super edges of the keyword's subnetwork."""
    e = _few(spark, sf_dir).withColumnRenamed("id", "edge_id")
    return full.cached_full_bundle(e, F.lit(True), m=4, iters=2).agg(F.count(F.lit(1)).alias("curves"))


# --- streams --------------------------------------------------------------------------------------------


def _event_stream(spark, sf_dir) -> DataFrame:
    events = networks.table(spark, sf_dir, "events")
    days = [r.d for r in events.select(F.date_format("ts", "yyyy-MM-dd").alias("d")).distinct().orderBy("d").collect()]
    path = scratch_path(spark, "event-days")
    batches.write_slices(events, path, days, "ts")
    return batches.read_slices(spark, path, events.schema)


def _timed(stream: DataFrame) -> DataFrame:
    return stream.withColumn("ts", F.col("ts").cast("timestamp"))


@query
def stream_windows(spark, sf_dir):
    out = batches.drain(batches.tumbling(_timed(_event_stream(spark, sf_dir))), "complete")
    return out.select(F.col("start").cast("timestamp_ntz").alias("start"), "event_type", "edges")


@query
def stream_dedup(spark, sf_dir):
    s = _timed(_event_stream(spark, sf_dir))
    out = batches.drain(batches.without_repeats(s.unionByName(s)))
    return out.groupBy("event_type").agg(F.count(F.lit(1)).alias("events"))


@query
def batch_sessions(spark, sf_dir):
    """Activity sessions (6 hours' gap) of each user; the same plan runs on a stream."""
    e = networks.table(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    return batches.sessions(e).select("user_id", F.col("start").cast("timestamp_ntz").alias("start"), "events")


# --- surrounding operators --------------------------------------------------------------------------------


@query
def interval_join_replies(spark, sf_dir):
    """Events of one user within an hour after another of that user's events."""
    e = networks.table(spark, sf_dir, "events").select("event_id", "user_id", "ts")
    later = e.select(F.col("event_id").alias("later"), "user_id", F.col("ts").alias("ts2"))
    return e.join(later, "user_id").filter("ts2 > ts AND ts2 <= ts + INTERVAL 1 HOUR").select("event_id", "later")


@query
def asof_previous_event(spark, sf_dir):
    """Each order with its customer's last event by the time of day of the order's number (as-of join by union and last value)."""
    e = networks.table(spark, sf_dir, "events").select(F.col("user_id").alias("key"), F.col("ts").alias("at"), F.col("event_id"), F.lit(None).cast("long").alias("probe"))
    probes = networks.table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("key"), F.expr("timestampadd(MINUTE, CAST(c_custkey * 37 % 43200 AS INT), TIMESTAMP_NTZ'2024-01-01 00:00:00')").alias("at"), F.lit(None).cast("long").alias("event_id"), F.col("c_custkey").alias("probe"))
    w = Window.partitionBy("key").orderBy("at", F.col("probe").isNotNull(), "event_id").rowsBetween(Window.unboundedPreceding, 0)
    return e.unionByName(probes).withColumn("last_event", F.last("event_id", ignorenulls=True).over(w)).filter("probe is not null").select(F.col("key").alias("c_custkey"), "last_event")


@query
def topk_super_edges(spark, sf_dir):
    s = grid.grid_state(_trade(spark, sf_dir, Request(("red",))), _levels(spark))[1]
    w = Window.partitionBy("level").orderBy(F.desc("w"), "c_lo", "c_hi")
    return s.withColumn("rank", F.row_number().over(w)).filter("rank <= 5").select("level", F.col("rank").cast("long").alias("rank"), "c_lo", "c_hi", "w")


@query
def set_ops_slices(spark, sf_dir):
    """Customers active in both halves, and in the first only."""
    first, second = (h.select("from_id") for h in _halves(spark, sf_dir))
    both = first.intersect(second).agg(F.count(F.lit(1)).alias("n")).withColumn("part", F.lit("both"))
    return both.unionByName(first.distinct().exceptAll(second.distinct()).agg(F.count(F.lit(1)).alias("n")).withColumn("part", F.lit("first only")))


@query
def grouping_sets(spark, sf_dir):
    e = networks.trade_edges(spark, sf_dir).filter(has_token(F.col("text"), "red"))
    return e.cube("p_brand", "p_type").agg(F.count(F.lit(1)).alias("edges"))


@query
def pivot_types(spark, sf_dir):
    kinds = ["click", "purchase", "signup", "view", "logout"]
    return networks.event_edges(spark, sf_dir).withColumn("day", F.to_date("t").cast("string")).groupBy("day").pivot("text", kinds).agg(F.count(F.lit(1))).select("day", *[F.coalesce(k, F.lit(0)).alias(k) for k in kinds])


@query
def regression_cost(spark, sf_dir):
    """Regression of batch size on width over fixed slices (the slicer's line, as an aggregate)."""
    e = assign_batches(_trade(spark, sf_dir, Request(("red",))), fixed_slices(spark, T0, T1, "3 months")).groupBy("batch_no").agg(F.count(F.lit(1)).alias("n"))
    w = fixed_slices(spark, T0, T1, "3 months").select("batch_no", (F.unix_timestamp(F.col("hi").cast("timestamp")) - F.unix_timestamp(F.col("lo").cast("timestamp"))).cast("double").alias("w"))
    return e.join(w, "batch_no").agg(F.round(F.regr_slope("n", "w"), 9).alias("slope"), F.round(F.regr_intercept("n", "w"), 6).alias("intercept"))


@query
def sql_functions(spark, sf_dir):
    registered.register(spark)
    networks.trade_edges(spark, sf_dir).createOrReplaceTempView("trade_edges_v")
    return spark.sql("SELECT edge_id, edge_dist2(x1, y1, x2, y2) AS d2, edge_cell(x1, 2D) AS gx FROM trade_edges_v")


@query
def table_functions(spark, sf_dir):
    registered.register(spark)
    # each customer's span of one to ten units in slices, and the way from its nation's anchor to its place in four steps
    at, anchor = networks.place(F.col("c_custkey"), F.col("c_nationkey")), networks.anchor(F.col("c_nationkey"))
    names = zip(("x1", "y1", "x2", "y2"), (*anchor, *at))
    c = networks.table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("id"), (F.col("c_custkey") % 10 + 1).cast("double").alias("t1"), *[v.alias(k) for k, v in names])
    a = spark.sql("SELECT 'slice' AS what, id, CAST(batch_no AS BIGINT) AS k, lo AS a, hi AS b FROM {c}, LATERAL slice_table(0D, t1, 3D)", c=c)
    return a.unionByName(spark.sql("SELECT 'point' AS what, id, CAST(i AS BIGINT) AS k, x AS a, y AS b FROM {c}, LATERAL subdivide_edge(x1, y1, x2, y2, 4)", c=c.drop("t1")))


@query
def curves_as_json(spark, sf_dir):
    return store.as_geometry(full.straight(_few(spark, sf_dir), 2).select("id", "pts")).select("id", F.get_json_object("geometry", "$.type").alias("type"), F.round(F.get_json_object("geometry", "$.coordinates[0][0]").cast("double"), 6).alias("x0"))


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Super edges of one edge-aware batch at level 5."""
    e = _trade(spark, sf_dir, Request(("red",)))
    return bulk.cluster_batch(materialize(e, "flagship"), *common.empty_state(spark), _levels(spark, 5))[2]
