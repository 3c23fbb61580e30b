"""Connected components by alternating large-star and small-star steps on an edge table."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..storage import discard, materialize, rounds


def connected_components(edges: DataFrame, label: str = "components", max_rounds: int | None = None) -> DataFrame:
    """edges: a, b (long, unordered).  Returns node, root: every node of an edge with the smallest node of its component.

    Each step is one aggregation and one join on a node; a hot node's edges combine in the join's skew
    handling and shrink with every step.  Lineage ends after each round.
    """
    edges = edges.filter("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct()
    now = materialize(edges, label)
    state = _state(now)
    for _ in rounds(max_rounds, "the search for components"):
        both = now.unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.least(F.min("v"), F.first("u")).alias("m"))
        large = both.join(least, "u").filter("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        floor = large.groupBy("u").agg(F.min("v").alias("m"))
        joined = large.join(floor, "u")
        small = joined.filter("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(floor.select("u", F.col("m").alias("v"))).filter("u <> v").distinct()
        before, (now, last) = now, (materialize(_few_files(small, state[0]), label), state)
        discard(before)
        state = _state(now)
        if state == last:
            break
    return now.groupBy("u").agg(F.min("v").alias("root")).select(F.col("u").alias("node"), "root").unionByName(now.select(F.col("v").alias("node"), F.col("v").alias("root")).distinct())


def _state(edges: DataFrame) -> tuple[int, int | None]:
    """Count and order-free checksum of an edge set."""
    r = edges.agg(F.count(F.lit(1)).alias("n"), F.bit_xor(F.xxhash64("u", "v")).alias("h")).first()
    return r.n, r.h


def _few_files(edges: DataFrame, rows: int, rows_per_file: int = 500_000) -> DataFrame:
    """The edge set never grows, so the last count bounds the files that are worth writing."""
    return edges.coalesce(max(1, -(-rows // rows_per_file)))
