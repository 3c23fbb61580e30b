"""Cost and accuracy measures.  MEASURE: run, method, level, batch_no, step, metric, value."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.geometry import cell_of, dist2
from ..operators.clustering.common import centres

MEASURE = "run string, method string, level int, batch_no int, step string, metric string, value double"


def measures(spark: SparkSession, rows: list[tuple]) -> DataFrame:
    return spark.createDataFrame(rows, MEASURE)


def response_times(m: DataFrame, steps: tuple[str, ...] | None = None) -> DataFrame:
    """Mean seconds per batch and method, and mean batch size (over batches and runs)."""
    t = m.filter("metric = 'seconds'")
    if steps:
        t = t.filter(F.col("step").isin(*steps))
    per = t.groupBy("run", "method", "batch_no").agg(F.sum("value").alias("s"))
    size = m.filter("metric = 'rows'").groupBy("run", "method", "batch_no").agg(F.max("value").alias("rows"))
    return per.join(size, ["run", "method", "batch_no"], "left").groupBy("method").agg(F.avg("s").alias("seconds"), F.avg("rows").alias("rows"), F.count(F.lit(1)).alias("batches"))


def total_time(m: DataFrame) -> DataFrame:
    """Seconds by method and step, with totals (step null)."""
    return m.filter("metric = 'seconds'").rollup("method", "step").agg(F.sum("value").alias("seconds")).filter("method is not null")


def first_result(m: DataFrame) -> DataFrame:
    """Seconds until the first batch is out, and the number of batches."""
    per = m.filter("metric = 'seconds'").groupBy("run", "method", "batch_no").agg(F.sum("value").alias("s"))
    return per.groupBy("run", "method").agg(F.min_by("s", "batch_no").alias("first_seconds"), F.sum("s").alias("total_seconds"), F.count(F.lit(1)).alias("batches"))


def summarise(m: DataFrame, by: tuple[str, ...] = ("method", "metric")) -> DataFrame:
    """Mean and standard deviation over participants or runs."""
    return m.groupBy(*by).agg(F.avg("value").alias("mean"), F.stddev_samp("value").alias("sd"), F.count(F.lit(1)).alias("n"))


def super_edge_count(super_edges: DataFrame) -> DataFrame:
    return super_edges.groupBy("level").agg(F.count(F.lit(1)).alias("super_edges"), F.sum("w").alias("raw_in_super_edges"))


def density(super_edges: DataFrame, raw: DataFrame) -> DataFrame:
    """Super edges over raw edges, per level."""
    n = raw.agg(F.count(F.lit(1)).alias("raw"))
    return super_edge_count(super_edges).crossJoin(F.broadcast(n)).withColumn("density", F.round(F.col("super_edges") / F.col("raw"), 9)).drop("raw_in_super_edges")


def graph_density(super_edges: DataFrame, clusters: DataFrame, directed: bool = False) -> DataFrame:
    """Edges over possible edges between clusters, per level."""
    k = clusters.groupBy("level").agg(F.count(F.lit(1)).alias("clusters"))
    s = super_edges.groupBy("level").agg((F.sum((F.col("w_fwd") > 0).cast("long") + (F.col("w_rev") > 0).cast("long")) if directed else F.count(F.lit(1))).alias("edges"))
    possible = F.col("clusters") * (F.col("clusters") - 1) / (1 if directed else 2)
    return k.join(s, "level", "left").withColumn("graph_density", F.round(F.when(possible > 0, F.coalesce("edges", F.lit(0)) / possible).otherwise(F.lit(0.0)), 9))


def network_stats(edges: DataFrame) -> DataFrame:
    ends = edges.select(F.col("x1").alias("x"), F.col("y1").alias("y")).unionByName(edges.select(F.col("x2").alias("x"), F.col("y2").alias("y")))
    points = ends.distinct().agg(F.count(F.lit(1)).alias("vertices"))
    return edges.agg(F.count(F.lit(1)).alias("edges"), F.approx_count_distinct("from_id", 0.02).alias("approx_sources")).crossJoin(points)


def pixels(curves: DataFrame, cell: float, steps: int = 16) -> DataFrame:
    """Cells that polylines (pts) pass, sampled ``steps`` times per segment: gx, gy, distinct."""
    seg = curves.select(F.explode(F.transform(F.sequence(F.lit(0), F.size("pts") - 2), lambda i: F.struct(F.col("pts")[i].alias("p"), F.col("pts")[i + 1].alias("q")))).alias("s"))
    at = seg.select("s.p", "s.q", F.explode(F.sequence(F.lit(0), F.lit(steps))).alias("k"))
    t = F.col("k") / F.lit(float(steps))
    return at.select(cell_of(F.col("p.x") + (F.col("q.x") - F.col("p.x")) * t, cell).alias("gx"), cell_of(F.col("p.y") + (F.col("q.y") - F.col("p.y")) * t, cell).alias("gy"))


def white_space(curves: DataFrame, box: tuple[float, float, float, float], cell: float) -> DataFrame:
    """Share of the box's cells that no curve passes (a proxy for readability)."""
    wide, high = round((box[2] - box[0]) / cell), round((box[3] - box[1]) / cell)
    x0, y0 = int(box[0] // cell), int(box[1] // cell)
    used = pixels(curves, cell).distinct().filter(F.col("gx").between(x0, x0 + wide - 1) & F.col("gy").between(y0, y0 + high - 1))
    return used.agg(F.count(F.lit(1)).alias("inked")).withColumn("cells", F.lit(wide * high).cast("long")).withColumn("white_share", F.round(1 - F.col("inked") / F.col("cells"), 9))


def ink(edges: DataFrame) -> DataFrame:
    """Total drawn length of straight edges."""
    return edges.agg(F.count(F.lit(1)).alias("edges"), F.round(F.sum(F.sqrt(dist2("x1", "y1", "x2", "y2"))), 4).alias("ink"))


def crossings(drawn: DataFrame, cell: float = 8.0) -> DataFrame:
    """Proper crossings of straight super edges, per level: a pair is met in the first cell that both boxes cover."""
    span = lambda a, b: F.sequence(cell_of(F.least(a, b), cell), cell_of(F.greatest(a, b), cell))
    low = {"lx": cell_of(F.least("x1", "x2"), cell), "ly": cell_of(F.least("y1", "y2"), cell)}
    keyed = drawn.select("level", "id", "x1", "y1", "x2", "y2").withColumns(low).withColumn("gx", F.explode(span("x1", "x2"))).withColumn("gy", F.explode(span("y1", "y2")))
    a = keyed.select("level", "gx", "gy", *[F.col(c).alias(f"a_{c}") for c in ("id", "x1", "y1", "x2", "y2", "lx", "ly")])
    b = keyed.select("level", "gx", "gy", *[F.col(c).alias(f"b_{c}") for c in ("id", "x1", "y1", "x2", "y2", "lx", "ly")])

    def side(px, py, qx, qy, rx, ry):
        return F.signum((F.col(qx) - F.col(px)) * (F.col(ry) - F.col(py)) - (F.col(qy) - F.col(py)) * (F.col(rx) - F.col(px)))

    a_sees = side("a_x1", "a_y1", "a_x2", "a_y2", "b_x1", "b_y1") * side("a_x1", "a_y1", "a_x2", "a_y2", "b_x2", "b_y2") < 0
    b_sees = side("b_x1", "b_y1", "b_x2", "b_y2", "a_x1", "a_y1") * side("b_x1", "b_y1", "b_x2", "b_y2", "a_x2", "a_y2") < 0
    once = (F.col("gx") == F.greatest("a_lx", "b_lx")) & (F.col("gy") == F.greatest("a_ly", "b_ly"))
    met = a.join(b, ["level", "gx", "gy"]).filter("a_id < b_id").filter(once & a_sees & b_sees)
    return met.groupBy("level").agg(F.count(F.lit(1)).alias("crossings"))


def faithfulness(edges: DataFrame, clusters: DataFrame, levels: DataFrame, picks: int = 4) -> DataFrame:
    """Per level: does the largest surplus of targets over sources among the ``picks`` largest clusters stand for the truth?

    truth: raw ends within rho of each centre; shown: what the clusters hold.  A level is one question.
    """
    top = Window.partitionBy("level").orderBy(F.desc("n"), "cluster_id")
    asked = clusters.withColumn("r", F.row_number().over(top)).filter(F.col("r") <= picks).drop("r")
    c = centres(asked).join(F.broadcast(levels), "level")
    ends = edges.select(F.lit(-1).alias("s"), F.col("x1").alias("x"), F.col("y1").alias("y")).unionByName(edges.select(F.lit(1).alias("s"), F.col("x2").alias("x"), F.col("y2").alias("y")))
    inside = ends.join(F.broadcast(c), dist2("x", "y", "cx", "cy") <= F.col("rho") * F.col("rho"))
    truth = inside.groupBy("level", "cluster_id").agg(F.sum("s").alias("surplus"))
    said = asked.select("level", "cluster_id", (F.col("n_to") - F.col("n_from")).alias("shown")).join(truth, ["level", "cluster_id"], "left").withColumn("surplus", F.coalesce("surplus", F.lit(0)))
    best = lambda v: F.max(F.struct(v, (-F.col("cluster_id")).alias("neg")))["neg"]
    return said.groupBy("level").agg(best("surplus").alias("a"), best("shown").alias("b")).select("level", (F.col("a") == F.col("b")).cast("int").alias("score"))


def redraw_stats(ops: DataFrame) -> DataFrame:
    return ops.groupBy("level", "batch_no").agg(F.sum((F.col("op") == "redraw").cast("long")).alias("redrawn"), F.sum((F.col("op") == "draw").cast("long")).alias("drawn"))


def work_counters(edges: DataFrame, clusters: DataFrame, levels: DataFrame) -> DataFrame:
    """Deterministic cost of a round: candidates, candidate pairs, edges - in place of milliseconds."""
    from ..operators.clustering import bulk, common

    e = common.expand_levels(edges, levels)
    _, long_edges = common.split_short(e)
    cands = common.candidates(common.vertices(long_edges), common.centres(clusters))
    pairs = bulk.pair_candidates(cands).groupBy("level").agg(F.count(F.lit(1)).alias("pairs"))
    return e.groupBy("level").agg(F.count(F.lit(1)).alias("edges")).join(cands.groupBy("level").agg(F.count(F.lit(1)).alias("candidates")), "level", "left").join(pairs, "level", "left").fillna(0)
