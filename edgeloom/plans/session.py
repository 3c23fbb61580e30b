"""The progressive session: slice, cluster, bundle, repair, emit - batch by batch, for all levels at once.

Two engines give a batch.  ``bulk`` is joins and aggregations for slices of any size; centres stand still within a round.
``fold`` applies the sequential rules, one task a level and one job a batch, for slices of some thousand edges; centres move
after every edge, or only between batches with ``freeze``, which is what ``bulk`` computes.  The engine is always named: no
size decides it.

State lies in the shared folder by batch number.  A batch counts once its commit file is there, so a session
that is opened again under the same root goes on behind its last whole batch, and a batch that is run again changes nothing.
"""

from __future__ import annotations

import itertools
import json
import time
from collections.abc import Callable, Iterable, Iterator
from dataclasses import dataclass, field, replace
from datetime import datetime
from functools import cached_property, reduce

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import integration
from ..operators.bundling import full, incremental, spread, tree
from ..operators.clustering import bulk, common
from ..operators.request import Request, RhythmSlicer, rhythm_slices, run_request, slice_predicate
from ..storage import materialize, read_texts, scratch_path, write_text
from . import level_step
from .measures import MEASURE

#: Batches that one job of the fold engine runs at most, where their slices are known ahead.
STRETCH = 64


@dataclass(frozen=True)
class Config:
    """clusterer: nearest or edge_aware; bundler: full, tree or none.  The baseline is nearest + full, the proposal edge_aware + tree.

    strict, max_children, max_depth and max_nodes are options of the fold engine's tree.
    """

    clusterer: str = "edge_aware"
    bundler: str = "tree"
    levels: dict[int, float] = field(default_factory=common.planar_levels)
    delta: float = 0.6
    match: str = "cell_pair"
    rounds: int = 1
    engine: str = "fold"
    freeze: bool = False
    update: str = "eager"
    render: str = "layers"
    m: int = 8
    iters: int = 10
    step: float = 0.04
    strict: bool = False
    max_children: int | None = None
    max_depth: int | None = None
    max_nodes: int | None = None

    @property
    def method(self) -> str:
        return f"{self.clusterer}+{self.bundler}"

    def rules(self) -> level_step.Rules:
        return level_step.Rules(self.clusterer, self.bundler, self.delta, self.update, self.render, self.m, self.iters, self.step, self.freeze, self.strict, self.max_children, self.max_depth, self.max_nodes)


@dataclass
class BatchResult:
    """What a batch left.  Frames over the state after it (clusters, super_edges, drawn, tree) and of the batch alone (curves,
    ops) are made when they are asked for: many batches may pass before one is looked at."""

    batch_no: int
    read: Callable[[], tuple[DataFrame, ...]]
    seconds: float
    measures: list[tuple]

    @cached_property
    def _frames(self) -> dict[str, DataFrame]:
        return dict(zip(("clusters", "super_edges", "curves", "ops", "drawn", "tree"), self.read()))

    clusters = property(lambda self: self._frames["clusters"])
    super_edges = property(lambda self: self._frames["super_edges"])
    curves = property(lambda self: self._frames["curves"])
    ops = property(lambda self: self._frames["ops"])
    drawn = property(lambda self: self._frames["drawn"])
    tree = property(lambda self: self._frames["tree"])


class ProgressiveSession:
    """A session under ``root`` (a folder of its own in the shared storage unless named)."""

    def __init__(self, spark: SparkSession, config: Config = Config(), name: str = "session", root: str | None = None):
        if config.engine not in ("fold", "bulk"):
            raise ValueError(f"unknown engine {config.engine!r}")
        self.spark, self.config, self.name = spark, config, name
        self.root = (root or scratch_path(spark, name)).rstrip("/")
        self.levels = common.levels_table(spark, config.levels)
        self.stopped = False
        self.commits: dict[int, dict] = {}
        for text in read_texts(spark, f"{self.root}/commits").values():
            commit = json.loads(text)
            if commit["config"] != repr(config):
                raise ValueError(f"{self.root} holds a session with other settings")
            self.commits[commit["batch_no"]] = commit

    @property
    def batch_no(self) -> int:
        """The last whole batch."""
        return max(self.commits, default=0)

    def stop(self) -> None:
        """No further batch; all results so far stay valid."""
        self.stopped = True

    def simplify_batch(self, batch: DataFrame, number: int | None = None) -> BatchResult:
        """One batch of edges through clustering, tree refresh, bundling and layers.

        A number that was committed before is not run again: its result is given as it is.
        """
        number = self.batch_no + 1 if number is None else number
        if number not in self.commits:
            if number <= self.batch_no:
                raise ValueError(f"batch {number} comes before the last whole batch {self.batch_no}")
            began = time.monotonic()
            commit = self._fold(batch, number) if self.config.engine == "fold" else self._bulk(batch, number)
            commit |= {"batch_no": number, "config": repr(self.config), "seconds": time.monotonic() - began}
            write_text(self.spark, f"{self.root}/commits/{number:09d}", json.dumps(commit))
            self.commits[number] = commit
        return self.result(number)

    def result(self, number: int) -> BatchResult:
        """What a committed batch left."""
        commit = self.commits[number]
        spent = [(self.name, self.config.method, -1, number, step, "seconds", float(s)) for step, s in commit.get("steps", {}).items()]
        read = self._fold_frames if self.config.engine == "fold" else self._bulk_frames
        return BatchResult(number, lambda: read(commit), commit["seconds"], spent)

    def run(self, edges: DataFrame, request: Request, slices: Iterable[tuple[datetime, datetime]], limit_batches: int | None = None) -> Iterator[BatchResult]:
        """A batch per slice; the consumer may stop at any time.  Slices that were committed before are not run again."""
        for k, (lo, hi) in enumerate(slices, 1):
            if self.stopped or (limit_batches is not None and k > limit_batches):
                return
            yield self.simplify_batch(run_request(edges.filter(slice_predicate("t", lo, hi)), request), k)

    def run_rhythm(self, edges: DataFrame, request: Request, slicer: RhythmSlicer, cost: str = "seconds", limit_batches: int | None = None) -> Iterator[BatchResult]:
        """A batch per slice whose width keeps its cost at the slicer's rhythm.

        cost: "seconds" of the whole batch, or "rows" of its answer, which is the same on every run.  Costs are
        committed with their batch, so a session that is opened again continues with the same widths.

        Rows don't depend on what batches do, so the fold engine takes the slices of all from one pass and runs stretches of
        1, 2, 4 and up to ``STRETCH`` batches as one job each: the first result is out as soon as before.
        """
        if cost == "rows" and self.config.engine == "fold":
            yield from self._run_stretches(edges, request, slicer, limit_batches)
            return
        k = 0
        while (span := slicer.next()) is not None and not self.stopped and (limit_batches is None or k < limit_batches):
            k += 1
            result = self.simplify_batch(run_request(edges.filter(slice_predicate("t", *span)), request), k)
            spent = result.seconds if cost == "seconds" else float(self._rows(k))
            slicer.record(spent)
            yield result

    def _run_stretches(self, edges: DataFrame, request: Request, slicer: RhythmSlicer, limit_batches: int | None) -> Iterator[BatchResult]:
        slices = itertools.islice(rhythm_slices(edges, request, slicer), limit_batches)
        most = 1
        while not self.stopped and (stretch := list(itertools.islice(slices, most))):
            new = [s for s in stretch if s[0] not in self.commits]
            if new:
                self._fold_stretch(edges, request, new)
            most = min(STRETCH, most * 2)
            for k, *_ in stretch:
                if self.stopped:
                    return
                yield self.result(k)

    def _rows(self, number: int) -> int:
        commit = self.commits[number]
        if "rows" not in commit:
            rows = self._kind(commit, "work").filter("label = 'query rows'").agg(F.max("n").alias("n")).first().n
            commit["rows"] = int(rows or 0)
        return commit["rows"]

    def measures(self) -> DataFrame:
        """MEASURE rows of all whole batches: counters and seconds by level and step, and seconds of the whole batch."""
        rows = [m for n in sorted(self.commits) for m in self.result(n).measures]
        rows += [(self.name, self.config.method, -1, n, "all", "batch_seconds", float(c["seconds"])) for n, c in sorted(self.commits.items())]
        out = self.spark.createDataFrame(rows, MEASURE)
        if self.config.engine == "fold" and self.commits:
            state = self.spark.read.schema(level_step.STATE).parquet(*[p for _, c in sorted(self.commits.items()) for p in (c["path"], *c.get("curves", ()))])
            w = state.filter("kind = 'work'").select(F.lit(self.name).alias("run"), F.lit(self.config.method).alias("method"), "level", F.col("a").cast("int").alias("batch_no"), F.split("label", " ")[0].alias("step"), F.split("label", " ")[1].alias("metric"), F.col("n").cast("double").alias("value"))
            seconds = F.col("metric") == "micros"
            out = out.unionByName(w.withColumn("value", F.when(seconds, F.col("value") / 1e6).otherwise(F.col("value"))).withColumn("metric", F.when(seconds, F.lit("seconds")).otherwise(F.col("metric"))))
        return out

    # --- fold: one job a batch ---------------------------------------------------------------------------

    def _fold(self, batch: DataFrame, number: int) -> dict:
        path = f"{self.root}/state/{number:09d}"
        self._folded(batch.withColumn("_batch", F.lit(number)), [number], spread.SHARE).drop("_batch").write.mode("overwrite").parquet(path)
        if self.config.bundler != "full":
            return {"path": path}
        straight = self._kind({"path": path}, "straight")
        sizes = {r["level"]: r["count"] for r in straight.groupBy("level").count().collect()}
        return {"path": path, "curves": [self._spread(straight, sizes, number, f"{path}-curves")] if sizes else []}

    def _spread(self, straight: DataFrame, sizes: dict[int, int], number: int, path: str) -> str:
        """Curves of levels that are too large for one task, and their counters, as rows of the state."""
        cfg, rules = self.config, self.config.rules()
        edges = straight.select("level", F.col("a").alias("id"), F.col("c").alias("at"), *full.ENDS)
        curves, counted = spread.bend_levels(edges, sizes, cfg.delta, cfg.m, cfg.iters, cfg.step, rules.stiffness, full.EPS)
        work = counted.select("level", F.inline(F.array(*[F.struct(F.lit(f"bundle {c}").alias("label"), F.col(c).alias("n")) for c in ("pairs", "micros")])))
        rows = [curves.select("level", F.col("id").alias("a"), "pts", F.lit(number).cast("long").alias("n")).withColumn("kind", F.lit("curve")), work.withColumn("kind", F.lit("work")).withColumn("a", F.lit(number).cast("long"))]
        fields = self.spark.createDataFrame([], level_step.STATE).schema
        state = [r.select(*[(F.col(f.name) if f.name in r.columns else F.lit(level_step.UNUSED.get(f.name)).cast(f.dataType)).alias(f.name) for f in fields]) for r in rows]
        state[0].unionByName(state[1]).write.mode("overwrite").parquet(path)
        return path

    def _fold_stretch(self, edges: DataFrame, request: Request, slices: list[tuple[int, datetime, datetime, float]]) -> None:
        """Consecutive batches in one job.  Each leaves its state and is committed; seconds are shared out evenly."""
        began = time.monotonic()
        number = reduce(lambda rest, s: F.when(F.col("t") < F.lit(s[2]).cast("timestamp_ntz"), F.lit(s[0])).otherwise(rest), reversed(slices), F.lit(None).cast("int"))
        batch = run_request(edges.filter(slice_predicate("t", slices[0][1], slices[-1][2])), request).withColumn("_batch", number)
        path = f"{self.root}/state/{slices[0][0]:09d}-{slices[-1][0]:09d}"
        self._folded(batch, [s[0] for s in slices]).write.mode("overwrite").partitionBy("_batch").parquet(path)
        seconds = (time.monotonic() - began) / len(slices)
        for k, _, _, rows in slices:
            commit = {"path": f"{path}/_batch={k}", "rows": int(rows), "batch_no": k, "config": repr(self.config), "seconds": seconds}
            write_text(self.spark, f"{self.root}/commits/{k:09d}", json.dumps(commit))
            self.commits[k] = commit

    def _folded(self, batches: DataFrame, numbers: list[int], most: int | None = None) -> DataFrame:
        """States after each of the batches ``numbers`` (column ``_batch`` of the edges and of the states).

        The full bundler's curves of a level with more than ``most`` edges are left open.
        """
        rules = replace(self.config.rules(), spread=most)
        order = ["edge_id"] if rules.freeze or "t" not in batches.columns else ["t", "edge_id"]
        # a row without an edge brings every level's radius, also where a batch is empty
        rows = batches.select("edge_id", "x1", "y1", "x2", "y2", "_batch", *[c for c in order if c != "edge_id"], common.level_rows(self.config.levels))
        rows = rows.unionByName(self.levels, allowMissingColumns=True)
        last = self.batch_no
        before = self._state(self.commits[last]).filter(F.col("kind").isin(*level_step.CARRIED)) if last else self.spark.createDataFrame([], level_step.STATE)

        def run(new: pd.DataFrame, held: pd.DataFrame) -> pd.DataFrame:
            edges = new[new["edge_id"].notna()].astype({"edge_id": "int64"}).sort_values(order)
            level, rho, out = int(new["level"].iloc[0]), float(new["rho"].iloc[0]), []
            for number in numbers:
                after = level_step.run_level(level, rho, edges[edges["_batch"] == number], held, number, rules)
                if number != numbers[-1]:
                    held = after[after["kind"].isin(level_step.CARRIED)]
                after["_batch"] = number
                out.append(after)
            return pd.concat(out, ignore_index=True) if len(out) > 1 else out[0]

        # dealt into a fixed number of tasks: adaptive execution would put small levels, each of which may be long work, into one
        flat = common.by_level(rows).groupBy("level").cogroup(common.by_level(before).groupBy("level")).applyInPandas(run, f"{level_step.FLAT}, _batch int")
        return flat.withColumn("pts", spread.points_of("pts"))

    def _state(self, commit: dict) -> DataFrame:
        return self.spark.read.schema(level_step.STATE).parquet(commit["path"], *commit.get("curves", ()))

    def _kind(self, commit: dict, kind: str) -> DataFrame:
        return self._state(commit).filter(F.col("kind") == kind)

    def _fold_frames(self, commit: dict) -> tuple[DataFrame, ...]:
        kind = lambda k: self._kind(commit, k)
        clusters = kind("cluster").select("level", F.col("a").alias("cluster_id"), F.col("x1").alias("sx"), F.col("y1").alias("sy"), "n", F.col("m").alias("n_from"), F.col("o").alias("n_to"))
        super_edges = kind("super").select("level", F.col("a").alias("c_lo"), F.col("b").alias("c_hi"), F.col("n").alias("w"), F.col("m").alias("w_fwd"), F.col("o").alias("w_rev"), F.col("c").cast("int").alias("batch_no"))
        curves = kind("curve").select("level", F.col("a").alias("id"), "pts", F.col("n").cast("int").alias("batch_no"))
        said = F.split("label", r"\|")
        ops = kind("op").select("level", F.col("n").cast("int").alias("batch_no"), F.col("a").cast("int").alias("layer"), said[0].alias("op"), said[1].alias("reason"))
        drawn = kind("drawn").select("level", F.col("a").alias("c_lo"), F.col("b").alias("c_hi"), F.col("c").alias("id"), F.col("o").cast("int").alias("batch_no"), "x1", "y1", "x2", "y2")
        nodes = kind("node").select("level", F.col("a").alias("node_id"), F.when(F.col("label") != "root", F.col("b")).alias("parent_id"), F.col("label").alias("kind"), F.col("c").cast("int").alias("depth"), "path", *[F.col(c).alias(f"s{c}") for c in ("x1", "y1", "x2", "y2")], F.col("n").alias("w"))
        return clusters, super_edges, curves, ops, drawn, nodes

    # --- bulk: joins and aggregations ----------------------------------------------------------------------

    def _bulk_frames(self, commit: dict) -> tuple[DataFrame, ...]:
        read = lambda name: self.spark.read.parquet(f"{commit['path']}/{name}")
        return tuple(read(name) for name in ("clusters", "super_edges", "curves", "ops", "drawn", "tree"))

    def _bulk(self, batch: DataFrame, number: int) -> dict:
        cfg, clock = self.config, time.monotonic
        path = f"{self.root}/state/{number:09d}"

        def keep(df: DataFrame, name: str) -> DataFrame:
            df.write.mode("overwrite").parquet(f"{path}/{name}")
            return self.spark.read.schema(df.schema).parquet(f"{path}/{name}")

        t0 = clock()
        batch = materialize(batch, "session-batch")
        t1 = clock()
        first = not self.batch_no
        if first:
            (before, links), old_tree, old_drawn = common.empty_state(self.spark), tree.empty_tree(self.spark), None
        else:
            before, links, _, _, old_drawn, old_tree = self._bulk_frames(self.commits[self.batch_no])
        _, clusters, super_edges = bulk.cluster_batch(batch, before, links, self.levels, cfg.clusterer, cfg.match, number, rounds=cfg.rounds)
        clusters, super_edges = keep(clusters, "clusters"), keep(super_edges, "super_edges")
        t2 = clock()
        now = materialize(integration.drawn_at_centres(super_edges, clusters), "session-drawn")
        if first:
            affected, changed = now.limit(0), now
        else:
            hit = integration.affected_relaxed(old_drawn, clusters, self.levels) if cfg.update == "relaxed" else integration.affected_eager(old_drawn, integration.moved_clusters(before, clusters))
            affected = materialize(hit, "session-affected")
            new = now.join(old_drawn.select("level", "c_lo", "c_hi"), ["level", "c_lo", "c_hi"], "left_anti")
            again = now.join(affected.select("level", "c_lo", "c_hi"), ["level", "c_lo", "c_hi"], "left_semi")
            changed = materialize(new.unionByName(again), "session-changed")
        edges = changed.select("level", "id", "x1", "y1", "x2", "y2")
        nodes = old_tree
        if cfg.bundler == "tree":
            if first:
                nodes = tree.build_tree(edges, cfg.delta)
            else:
                nodes = tree.insert_edges(tree.delete_edges(old_tree, affected.select("level", "id")), edges, cfg.delta)
            curves = incremental.bundle_incremental(nodes, edges.select("level", "id"), m=cfg.m, iters=cfg.iters, step=cfg.step).select("level", "id", "pts")
        elif cfg.bundler == "full":
            curves = full.bundle_full(now.select("level", "id", "x1", "y1", "x2", "y2"), cfg.delta, cfg.m, cfg.iters, cfg.step, by=("level",))
        else:
            curves = full.straight(edges.select("level", "id", "x1", "y1", "x2", "y2"), cfg.m, ("level",)).select("level", "id", "pts")
        keep(nodes, "tree")
        keep(curves.withColumn("batch_no", F.lit(number)), "curves")
        t3 = clock()
        keep(integration.layer_ops(affected, number, cfg.render, now), "ops")
        # relaxed mode leaves unaffected edges where they were drawn
        drawn = now if cfg.update != "relaxed" or first else old_drawn.join(changed.select("level", "c_lo", "c_hi"), ["level", "c_lo", "c_hi"], "left_anti").unionByName(changed)
        keep(drawn, "drawn")
        return {"path": path, "steps": {"query": t1 - t0, "cluster": t2 - t1, "bundle": t3 - t2, "emit": clock() - t3}}
