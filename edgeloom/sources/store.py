"""Where networks live: day-partitioned Parquet, token postings, other formats, a database."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from ..functions.text import tokens


def morton(x: F.Column, y: F.Column, bits: int = 12, lo: tuple[float, float] = (-180.0, -90.0), hi: tuple[float, float] = (180.0, 90.0)) -> F.Column:
    """Space-filling key: interleaved bits of the scaled coordinates."""
    side = (1 << bits) - 1
    scaled = [F.greatest(F.lit(0), F.least(F.lit(side), F.floor((c - a) / (b - a) * side))).cast("long") for c, a, b in zip((x, y), lo, hi)]
    out = F.lit(0).cast("long")
    for k in range(bits):
        for d, c in enumerate(scaled):
            out = out.bitwiseOR(F.shiftleft(F.shiftright(c, k).bitwiseAND(F.lit(1).cast("long")), 2 * k + d))
    return out


def write_network(edges: DataFrame, path: str, mode: str = "overwrite", unit: str = "day") -> None:
    """Partition by day (or another unit) of the slicing attribute; files are sorted by space inside, so box filters prune row groups."""
    keyed = edges.withColumn("slice_day", F.to_date(F.date_trunc(unit, "t"))).withColumn("_z", morton(F.col("x1"), F.col("y1")))
    keyed.repartitionByRange("slice_day", "_z").sortWithinPartitions("slice_day", "_z").drop("_z").write.mode(mode).partitionBy("slice_day").parquet(path)


def read_network(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(path)


def token_postings(edges: DataFrame) -> DataFrame:
    """Inverted index: token, slice_day, edge_id (distinct).  The day in the key splits frequent tokens."""
    return edges.select(F.explode(F.array_distinct(tokens(F.col("text")))).alias("token"), F.to_date("t").alias("slice_day"), "edge_id")


def lookup(edges: DataFrame, postings: DataFrame, token: str) -> DataFrame:
    """Edges whose text has a token, by the index."""
    hits = postings.filter(F.col("token") == token.lower()).select("edge_id")
    return edges.join(hits, "edge_id", "left_semi")


def read_edges(spark: SparkSession, path: str, kind: str = "parquet", schema: StructType | str | None = None, **options) -> DataFrame:
    """Edges from Parquet, ORC, CSV or JSON files."""
    reader = spark.read.format(kind).options(**options)
    return (reader.schema(schema) if schema is not None else reader).load(path)


def read_database(spark: SparkSession, url: str, name: str, lower: str, upper: str, column: str = "t", partitions: int = 32, **options) -> DataFrame:
    """Edges from a relational store, read in ranges of the slicing attribute."""
    return spark.read.format("jdbc").options(url=url, dbtable=name, partitionColumn=column, lowerBound=lower, upperBound=upper, numPartitions=str(partitions), **options).load()


def write_json_lines(curves: DataFrame, path: str) -> None:
    """Curves for a frontend: one JSON object per line."""
    curves.write.mode("overwrite").json(path)


def as_geometry(curves: DataFrame) -> DataFrame:
    """Curves as strings of line geometries."""
    line = F.to_json(F.struct(F.lit("LineString").alias("type"), F.transform("pts", lambda p: F.array(p["x"], p["y"])).alias("coordinates")))
    return curves.withColumn("geometry", line).drop("pts")
