"""Steps that both clustering rules share."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ...functions.geometry import cell_of, dist2

CLUSTER = "level int, cluster_id long, sx double, sy double, n long, n_from long, n_to long"
SUPER_EDGE = "level int, c_lo long, c_hi long, w long, w_fwd long, w_rev long, batch_no int"
#: New clusters take the id of the end that founds them: edge id times four plus the side.
SIDES = {"L": 0, "R": 1, "M": 2}


def levels_table(spark: SparkSession, levels: dict[int, float]) -> DataFrame:
    """level, rho: a handful of constant rows, known to the optimizer."""
    return spark.range(1).select(level_rows(levels))


def level_rows(levels: dict[int, float]) -> F.Column:
    """Generates level, rho: each row once per level, without a join."""
    return F.inline(F.array(*[F.struct(F.lit(int(k)).alias("level"), F.lit(float(v)).alias("rho")) for k, v in levels.items()]))


def planar_levels(first: int = 3, last: int = 7) -> dict[int, float]:
    return {z: 64.0 / 2**z for z in range(first, last + 1)}


def empty_state(spark: SparkSession) -> tuple[DataFrame, DataFrame]:
    return spark.createDataFrame([], CLUSTER), spark.createDataFrame([], SUPER_EDGE)


def expand_levels(batch: DataFrame, levels: DataFrame) -> DataFrame:
    """Every edge at every level (the level table is constant and broadcast)."""
    return batch.select("edge_id", "x1", "y1", "x2", "y2").crossJoin(F.broadcast(levels))


def by_level(df: DataFrame, partitions: int = 16) -> DataFrame:
    """Dealt by level into a fixed number of partitions, which adaptive execution doesn't merge: levels run side by side."""
    return df.repartition(partitions, "level")


def split_short(edges: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(merged points of edges no longer than rho, longer edges); columns level, rho and the edge's."""
    short = dist2("x1", "y1", "x2", "y2") <= F.col("rho") * F.col("rho")
    points = edges.filter(short).select("level", "rho", "edge_id", F.lit("M").alias("side"), ((F.col("x1") + F.col("x2")) / 2).alias("x"), ((F.col("y1") + F.col("y2")) / 2).alias("y"))
    return points, edges.filter(~short)


def vertices(long_edges: DataFrame) -> DataFrame:
    """Both ends of each edge: level, rho, edge_id, side, x, y."""
    one = lambda side, x, y: long_edges.select("level", "rho", "edge_id", F.lit(side).alias("side"), F.col(x).alias("x"), F.col(y).alias("y"))
    return one("L", "x1", "y1").unionByName(one("R", "x2", "y2"))


def vertex_key(edge_id: str = "edge_id", side: str = "side") -> F.Column:
    return F.col(edge_id) * 4 + F.when(F.col(side) == "L", 0).when(F.col(side) == "R", 1).otherwise(2)


def centres(clusters: DataFrame) -> DataFrame:
    return clusters.select("level", "cluster_id", (F.col("sx") / F.col("n")).alias("cx"), (F.col("sy") / F.col("n")).alias("cy"))


def candidates(points: DataFrame, centres_: DataFrame, keep: tuple[str, ...] = ("edge_id", "side")) -> DataFrame:
    """Centres within rho of each point: an equi-join of the 3 x 3 cells around the centre, then the exact test.

    points: level, rho, x, y and ``keep``.  centres_: level, cluster_id, cx, cy.  A cell is rho wide.  Centres are far
    fewer than points, so they are the side that is repeated.
    """
    near = points.withColumn("gx", cell_of("x", F.col("rho"))).withColumn("gy", cell_of("y", F.col("rho")))
    radius = points.select("level", "rho").distinct().withColumnRenamed("rho", "_rho")
    around = lambda c: F.explode(F.sequence(cell_of(c, F.col("_rho")) - 1, cell_of(c, F.col("_rho")) + 1))
    celled = centres_.join(F.broadcast(radius), "level").withColumn("gx", around("cx")).withColumn("gy", around("cy")).drop("_rho")
    d2 = dist2("x", "y", "cx", "cy")
    return near.join(celled, ["level", "gx", "gy"]).withColumn("d2", d2).filter(F.col("d2") <= F.col("rho") * F.col("rho")).select("level", *keep, "cluster_id", "d2")


def nearest_of(cands: DataFrame, keys: tuple[str, ...] = ("level", "edge_id", "side")) -> DataFrame:
    """The nearest candidate of each point (ties: smaller id)."""
    return cands.groupBy(*keys).agg(F.min(F.struct("d2", "cluster_id")).alias("best")).select(*keys, F.col("best.cluster_id").alias("cluster_id"), F.col("best.d2").alias("d2"))
