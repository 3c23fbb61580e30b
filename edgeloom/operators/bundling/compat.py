"""Compatible pairs of edges: brute force, and lossless blocking.

All four terms of the compatibility are at most 1, so each must reach ``delta`` by itself: angles differ by at
most acos(delta), lengths by a fixed ratio, and middles lie within (1 / delta - 1) mean lengths.  Angle bins,
length octaves and midpoint cells of those sizes make an equi-join that loses no pair.
"""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ...functions.geometry import dist2, least_length_ratio, visibility_from_middles

ENDS = ("x1", "y1", "x2", "y2")
KEPT = ("dx", "dy", "len", "mx", "my")


def _keyed_value() -> F.Column:
    """Compatibility of a pair from what block keys hold: short enough to stay in compiled code."""
    c = F.col
    dot = F.abs(c("a_dx") * c("b_dx") + c("a_dy") * c("b_dy"))
    angle = dot / (c("a_len") * c("b_len"))
    mean = (c("a_len") + c("b_len")) / 2
    length = F.lit(2.0) / (mean / F.least("a_len", "b_len") + F.greatest("a_len", "b_len") / mean)
    gx, gy = c("a_mx") - c("b_mx"), c("a_my") - c("b_my")
    seen = visibility_from_middles("a_dx", "a_dy", "b_dx", "b_dy", gx, gy)
    # perpendicular edges have no common view: the angle is 0, and so is the value
    return F.when(angle < 1e-12, F.lit(0.0)).otherwise(angle * length * mean / (mean + F.sqrt(gx * gx + gy * gy)) * seen)


def block_keys(edges: DataFrame, delta: float) -> DataFrame:
    """Length octave, angle bin and middle of each edge with a length (columns o, g, mx, my are added)."""
    ratio = least_length_ratio(delta) * (1 - 1e-9)
    bins = max(1, int(math.pi / math.acos(delta)))
    length = F.sqrt(dist2(*ENDS))
    angle = F.pmod(F.atan2(F.col("y2") - F.col("y1"), F.col("x2") - F.col("x1")), F.lit(math.pi))
    return edges.filter(length > 0).select(
        "*", F.floor(F.ln(length) / F.lit(-math.log(ratio))).cast("int").alias("o"), F.least(F.floor(angle / F.lit(math.pi / bins)), F.lit(bins - 1)).cast("int").alias("g"),
        (F.col("x2") - F.col("x1")).alias("dx"), (F.col("y2") - F.col("y1")).alias("dy"), length.alias("len"), ((F.col("x1") + F.col("x2")) / 2).alias("mx"), ((F.col("y1") + F.col("y2")) / 2).alias("my"),
    )


def compatible_pairs(edges: DataFrame, delta: float, block: bool = True, by: tuple[str, ...] = (), others: DataFrame | None = None) -> DataFrame:
    """a < b (or a in ``edges``, b in ``others``) with compatibility ``ce`` >= delta, within equal ``by`` columns.

    edges: id, x1, y1, x2, y2 and ``by``.
    """
    across = others is not None
    if not block:
        # few rows in a file or two make very many pairs: dealt into a fixed number of tasks, with values per edge taken once
        parts = max(int(edges.sparkSession.conf.get("spark.sql.shuffle.partitions")), 64)
        terms = lambda df, p: block_keys(df, delta).select(*by, F.col("id").alias(p), *[F.col(c).alias(f"{p}_{c}") for c in KEPT])
        left, right = terms(edges, "a").repartition(parts, "a"), terms(others if across else edges, "b")
        pairs = left.join(right, list(by)) if by else left.crossJoin(right)
        pairs = pairs if across else pairs.filter("a < b")
        return pairs.withColumn("ce", _keyed_value()).filter(F.col("ce") >= delta).select(*by, "a", "b", "ce")
    ratio = least_length_ratio(delta) * (1 - 1e-9)
    bins = max(1, int(math.pi / math.acos(delta)))
    reach = (1 / delta - 1) * (1 + 1e-9)

    def wide(df: DataFrame, p: str) -> DataFrame:
        """Under its own octave only: one key."""
        size = F.lit(reach) * F.pow(F.lit(1 / ratio), F.col("o") + 1)
        return df.select(*by, F.col("id").alias(p), *[F.col(c).alias(f"{p}_{c}") for c in KEPT], F.col("o").alias("ko"), F.col("g").alias("kg"), F.floor(F.col("mx") / size).cast("long").alias("kx"), F.floor(F.col("my") / size).cast("long").alias("ky"))

    def narrow(df: DataFrame, p: str, octaves: tuple[int, ...]) -> DataFrame:
        """Under the octaves of edges as long or longer, with neighbouring bins and cells."""
        df = df.withColumn("ko", F.explode(F.array(*[F.col("o") + k for k in octaves])))
        df = df.withColumn("kg", F.explode(F.array_distinct(F.array(*[F.pmod(F.col("g") + k, F.lit(bins)) for k in (-1, 0, 1)]))))
        size = F.lit(reach) * F.pow(F.lit(1 / ratio), F.col("ko") + 1)
        cell = lambda v: F.floor(F.col(v) / size).cast("long")
        df = df.withColumn("kx", F.explode(F.sequence(cell("mx") - 1, cell("mx") + 1))).withColumn("ky", F.explode(F.sequence(cell("my") - 1, cell("my") + 1)))
        return df.select(*by, F.col("id").alias(p), F.col("o").alias("own"), *[F.col(c).alias(f"{p}_{c}") for c in KEPT], "ko", "kg", "kx", "ky")

    keys = [*by, "ko", "kg", "kx", "ky"]
    # keys are small and the pairs they make are many: a fixed dealing keeps adaptive execution from merging tasks
    parts = int(edges.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    dealt = lambda df: df.repartition(parts, *keys)
    keyed = block_keys(edges, delta)
    if across:
        other = block_keys(others, delta)
        same_or_longer = dealt(narrow(keyed, "a", (0, 1)).drop("own")).join(dealt(wide(other, "b")), keys)
        shorter = dealt(narrow(other, "b", (1,)).drop("own")).join(dealt(wide(keyed, "a")), keys)
        pairs = same_or_longer.unionByName(shorter)
    else:
        pairs = dealt(narrow(keyed, "a", (0, 1))).join(dealt(wide(keyed, "b")), keys).filter("own < ko OR a < b").drop("own")
    found = pairs.withColumn("ce", _keyed_value()).filter(F.col("ce") >= delta)
    lo, hi = (F.col("a"), F.col("b")) if across else (F.least("a", "b"), F.greatest("a", "b"))
    return found.select(*by, lo.alias("a"), hi.alias("b"), "ce")
