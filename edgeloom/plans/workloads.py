"""Named queries over whole sessions: combinations of methods, the workloads and what they measure.

Times differ from run to run, so workloads report what drives them (rows, candidates, curves, batches); ``bench.py`` takes
the same sessions' seconds.
"""

from __future__ import annotations

from concurrent.futures import ThreadPoolExecutor
from functools import reduce
from operator import or_

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators import integration
from ..operators.clustering import bulk, common
from ..operators.request import Request, RhythmSlicer, fixed_slices, run_request, selectivity, single_batch
from ..sources import networks
from ..storage import materialize, scratch_path
from ..streaming import batches
from . import measures as ms
from .queries import BOX, RED_BOLT, T0, T1, _levels, query
from .session import BatchResult, Config, ProgressiveSession

PAIR = {4: 4.0, 5: 2.0}
FIVE = {5: 2.0}
QUICK = {"m": 4, "iters": 2}
#: Requests of rising selectivity.
REQUESTS = {
    "red bolt brand 1x": Request(("red", "bolt"), extra=("p_brand LIKE 'Brand#1%'",)),
    "red bolt economy": Request(("red", "bolt"), extra=("p_type LIKE '%ECONOMY%'",)),
    "red bolt": RED_BOLT,
}


def _union(frames: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, frames)


def _edges(spark, sf_dir, request: Request = RED_BOLT) -> DataFrame:
    return materialize(run_request(networks.trade_edges(spark, sf_dir), request), "session-edges")


def _slices(spark, width: str) -> list[tuple]:
    return [(r.lo, r.hi) for r in fixed_slices(spark, T0, T1, width).orderBy("batch_no").collect()]


def _run(spark, edges: DataFrame, config: Config, width: str | None, name: str = "session") -> tuple[ProgressiveSession, list[BatchResult]]:
    """A session over slices of ``width``, or over all edges as a single batch."""
    session = ProgressiveSession(spark, config, name)
    out = [session.simplify_batch(edges)] if width is None else list(session.run(edges, Request(), _slices(spark, width)))
    return session, out


def _shown(results: list[BatchResult]) -> DataFrame:
    """Every super edge after every batch: weight, ends as drawn, and whether the batch brought a curve of it."""
    out = []
    for r in results:
        curved = r.curves.select("level", "id", F.lit(1).alias("curve"))
        rows = r.drawn.drop("batch_no").join(r.super_edges.select("level", "c_lo", "c_hi", "w"), ["level", "c_lo", "c_hi"]).join(curved, ["level", "id"], "left")
        out.append(rows.select(F.lit(r.batch_no).cast("long").alias("batch_no"), "level", "c_lo", "c_hi", "w", *[F.round(c, 6).alias(c) for c in ("x1", "y1", "x2", "y2")], F.coalesce("curve", F.lit(0)).alias("curve")))
    return _union(out)


def _named(name: str, config: Config, width: str | None) -> None:
    def run(spark, sf_dir):
        return _shown(_run(spark, _edges(spark, sf_dir), config, width, name)[1])

    run.__name__ = name
    query(run)


# --- combinations of methods and engines ----------------------------------------------------------------------

_named("session_progressive", Config(levels=PAIR, **QUICK), "1 year")
_named("session_baseline", Config("nearest", "full", levels=FIVE, **QUICK), "4 years")
_named("session_nearest_tree", Config("nearest", "tree", levels=FIVE, **QUICK), "4 years")
_named("session_edge_full", Config("edge_aware", "full", levels=FIVE, **QUICK), "4 years")
_named("session_relaxed", Config(levels=FIVE, update="relaxed", **QUICK), "4 years")
_named("session_exact", Config(levels=PAIR, bundler="none", m=2), "4 years")
_named("session_frozen", Config(levels=PAIR, freeze=True, **QUICK), "2 years")
_named("session_bulk", Config(levels=FIVE, engine="bulk", **QUICK), "4 years")
_named("session_bulk_baseline", Config("nearest", "full", levels=FIVE, engine="bulk", **QUICK), "4 years")
_named("session_single", Config(levels=PAIR, engine="bulk", **QUICK), None)
_named("session_strict", Config(levels={4: 4.0}, strict=True, **QUICK), "4 years")


@query
def cluster_scratch(spark, sf_dir):
    """The study's clustering baseline: all edges received so far are clustered anew with each batch."""
    e, out = _edges(spark, sf_dir), []
    for k, (_, hi) in enumerate(_slices(spark, "4 years"), 1):
        so_far = e.filter(F.col("t") < F.lit(hi).cast("timestamp_ntz"))
        _, _, s = bulk.cluster_batch(so_far, *common.empty_state(spark), _levels(spark, 4, 5), "nearest")
        out.append(s.select(F.lit(k).cast("long").alias("batch_no"), "level", "c_lo", "c_hi", "w"))
    return _union(out)


@query
def stream_session(spark, sf_dir):
    """Reply edges in files by ten days, streamed into the progressive session; the state after the last."""
    e = materialize(networks.reply_edges(spark, sf_dir), "replies")
    path = scratch_path(spark, "reply-days")
    for lo, hi in ((1, 11), (11, 21), (21, 32)):
        e.filter(F.dayofmonth("t").between(lo, hi - 1)).coalesce(1).write.mode("append").parquet(path)
    results = batches.run_session(batches.read_slices(spark, path, e.schema), ProgressiveSession(spark, Config(levels=FIVE, **QUICK)))
    return _shown(results[-1:])


# --- workloads --------------------------------------------------------------------------------------------------


@query
def clustering_by_batch_size(spark, sf_dir):
    """Slices of about equal size by the rhythm slicer: batches and super edges of both clusterers for each target."""
    e, out = _edges(spark, sf_dir), []
    for target in (250, 500):
        for rule in ("nearest", "edge_aware"):
            session = ProgressiveSession(spark, Config(rule, "none", levels={4: 4.0}, m=2), f"{rule}-{target}")
            last = list(session.run_rhythm(e, Request(), RhythmSlicer(T0, T1, rhythm=float(target), w0=180 * 86400), "rows"))[-1]
            rows = session.measures().filter("step = 'query' AND metric = 'rows'").agg(F.sum("value").cast("long").alias("rows"))
            out.append(rows.select(F.lit(rule).alias("method"), F.lit(target).cast("long").alias("target"), F.lit(last.batch_no).cast("long").alias("batches"), "rows", F.lit(last.super_edges.count()).cast("long").alias("super_edges")))
    return _union(out)


def _work(session: ProgressiveSession, metric: str) -> DataFrame:
    return session.measures().filter(F.col("metric") == metric).agg(F.sum("value").cast("long").alias(metric))


@query
def bundling_by_width(spark, sf_dir):
    """Curves that each bundler has to make as slices get wider: all so far, or what is new or has shifted."""
    e, out = _edges(spark, sf_dir), []
    for width in ("6 months", "1 year", "2 years"):
        for bundler in ("full", "tree"):
            session, results = _run(spark, e, Config("edge_aware", bundler, levels=FIVE, m=4, iters=1), width, f"{bundler}-{width}")
            out.append(_work(session, "curves").select(F.lit(bundler).alias("bundler"), F.lit(width).alias("width"), F.lit(len(results)).cast("long").alias("batches"), "curves"))
    return _union(out)


@query
def response_by_selectivity(spark, sf_dir):
    """Requests of rising selectivity: share, batches, rows, super edges and curves of the proposed combination."""
    network, out = networks.trade_edges(spark, sf_dir), []
    for name, request in REQUESTS.items():
        share = selectivity(network, request.to_column()).select(F.lit(name).alias("request"), "matched", "share")
        session, results = _run(spark, _edges(spark, sf_dir, request), Config(levels=FIVE, **QUICK), "2 years", name)
        out.append(share.crossJoin(_work(session, "curves")).select("request", "matched", "share", F.lit(len(results)).cast("long").alias("batches"), "curves", F.lit(results[-1].super_edges.count()).cast("long").alias("super_edges")))
    return _union(out)


@query
def single_against_progressive(spark, sf_dir):
    """Total work of one batch and of slices, by step, for the baseline and the proposed combination."""
    out = []
    for method, config in (("baseline", Config("nearest", "full", levels=FIVE, **QUICK)), ("proposed", Config(levels=FIVE, **QUICK))):
        for mode, width in (("single", None), ("progressive", "2 years")):
            edges = single_batch(networks.trade_edges(spark, sf_dir), RED_BOLT) if width is None else _edges(spark, sf_dir)
            session, results = _run(spark, edges, config, width, f"{method}-{mode}")
            work = session.measures().filter("metric IN ('rows', 'super_edges', 'curves')").groupBy("step").agg(F.sum("value").cast("long").alias("work"))
            out.append(work.select(F.lit(method).alias("method"), F.lit(mode).alias("mode"), F.lit(len(results)).cast("long").alias("batches"), "step", "work"))
    return _union(out)


@query
def thirty_nine_batches(spark, sf_dir):
    """A large request without simplification against 39 slices of it: rows of each batch, rows so far, and all rows."""
    from .queries import raw_layer

    e = materialize(run_request(networks.trade_edges(spark, sf_dir), Request(("red", "bolt", "gear"), "any")), "session-edges")
    session, _ = _run(spark, e, Config(levels={4: 4.0}, update="relaxed", **QUICK), "63 days")
    per = session.measures().filter("step = 'query' AND metric = 'rows'").select(F.col("batch_no").cast("long").alias("batch_no"), F.col("value").cast("long").alias("rows"))
    before = per.select(F.col("batch_no").alias("upto"), F.col("rows").alias("r"))
    so_far = per.join(F.broadcast(before), F.col("upto") <= F.col("batch_no")).groupBy("batch_no", "rows").agg(F.sum("r").alias("so_far"))
    return so_far.crossJoin(raw_layer(spark, sf_dir).agg(F.count(F.lit(1)).alias("raw")))


@query
def study_grid(spark, sf_dir):
    """Networks of three sizes at four zoom levels, drawn as they are, by the baseline and by the proposed combination: edges and ink."""
    network = networks.trade_edges(spark, sf_dir)
    # the network is made once, for what any of the requests asks for
    asked = network.filter(reduce(or_, (r.to_column() for r in REQUESTS.values()))).select(*networks.EDGE, "p_brand", "p_type")
    network = materialize(asked, "asked-edges")
    edges = {name: materialize(run_request(network, request), "session-edges") for name, request in REQUESTS.items()}
    drawn = {"baseline": Config("nearest", "full", levels=common.planar_levels(4, 7), m=4, iters=1), "proposed": Config(levels=common.planar_levels(4, 7), m=4, iters=1)}
    # a session is one task a level, most of them short: some sessions run side by side, those with the longest tasks first
    runs = [(name, variant) for name in reversed(REQUESTS) for variant in reversed(drawn)]
    with ThreadPoolExecutor(3) as pool:
        done = dict(zip(runs, pool.map(lambda r: _run(spark, edges[r[0]], drawn[r[1]], None, f"{r[0]} {r[1]}".replace(" ", "-"))[1][-1].drawn, runs)))
    out = []
    for name, e in edges.items():
        for variant in drawn:
            d = done[name, variant]
            out += [ms.ink(d.filter(F.col("level") == z)).select(F.lit(name).alias("request"), F.lit(variant).alias("variant"), F.lit(z).alias("level"), "edges", F.round("ink", 3).alias("ink")) for z in range(4, 8)]
        out += [ms.ink(e).select(F.lit(name).alias("request"), F.lit("original").alias("variant"), F.lit(z).alias("level"), "edges", F.round("ink", 3).alias("ink")) for z in range(4, 8)]
    return _union(out)


# --- measures of sessions --------------------------------------------------------------------------------------


@query
def session_measures(spark, sf_dir):
    """Counters by batch, level and step of the proposed combination."""
    session, _ = _run(spark, _edges(spark, sf_dir), Config(levels=PAIR, **QUICK), "2 years")
    m = session.measures().filter("metric IN ('rows', 'clusters', 'super_edges', 'curves', 'affected', 'moved', 'short')")
    return m.select(F.col("batch_no").cast("long").alias("batch_no"), "level", "step", "metric", F.col("value").cast("long").alias("value"))


def _measured(spark, sf_dir) -> DataFrame:
    e = _edges(spark, sf_dir)
    runs = [_run(spark, e, c, "2 years", name)[0].measures() for name, c in (("proposed", Config(levels=FIVE, **QUICK)), ("baseline", Config("nearest", "full", levels=FIVE, **QUICK)))]
    return materialize(_union(runs), "measured")


@query
def session_response_times(spark, sf_dir):
    """Mean seconds a batch by method from the sessions' own clocks; seconds are shown as above zero or not, so that runs compare."""
    out = ms.response_times(_measured(spark, sf_dir))
    return out.select("method", F.round("rows", 6).alias("rows"), "batches", (F.col("seconds") > 0).alias("timed"))


@query
def session_total_times(spark, sf_dir):
    """Seconds by method and step with totals, from the sessions' own clocks."""
    return ms.total_time(_measured(spark, sf_dir)).select("method", "step", (F.col("seconds") > 0).alias("timed"))


@query
def session_first_results(spark, sf_dir):
    """The first batch is out before the whole answer is."""
    return ms.first_result(_measured(spark, sf_dir)).select("run", "method", "batches", (F.col("first_seconds") < F.col("total_seconds")).alias("sooner"))


def _redrawn(name: str, render: str) -> None:
    def run(spark, sf_dir):
        _, results = _run(spark, _edges(spark, sf_dir), Config(levels=PAIR, bundler="none", m=2, render=render), "2 years")
        return ms.redraw_stats(_union([r.ops for r in results])).withColumn("batch_no", F.col("batch_no").cast("long"))

    run.__name__ = name
    query(run)


_redrawn("redraws_by_layer", "layers")
_redrawn("redraws_from_scratch", "scratch")


@query
def session_viewport(spark, sf_dir):
    """Zoom and pan in a finished session read its state; nothing is computed again."""
    _, results = _run(spark, _edges(spark, sf_dir), Config(levels=PAIR, bundler="none", m=2), "4 years")
    return integration.visible(results[-1].drawn, 5, BOX).select("level", "c_lo", "c_hi")


@query
def session_density(spark, sf_dir):
    """Super edges over raw edges and over possible edges, from the session's own clusters."""
    e = _edges(spark, sf_dir)
    _, results = _run(spark, e, Config(levels=common.planar_levels(), bundler="none", m=2), None)
    r = results[-1]
    return ms.density(r.super_edges, e).join(ms.graph_density(r.super_edges, r.clusters).drop("edges"), "level")


@query
def session_faithfulness(spark, sf_dir):
    """Do the largest clusters of the proposed clustering tell where ends arrive more than they leave?"""
    e = _edges(spark, sf_dir)
    _, results = _run(spark, e, Config(levels=common.planar_levels(), bundler="none", m=2), None)
    return ms.faithfulness(e, results[-1].clusters, _levels(spark))
