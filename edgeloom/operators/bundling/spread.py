"""The full bundler of levels too large for one task: tiles meet in shares, and pulls are summed by stretches of edges.

The rules are those of :func:`edgeloom.operators.bundling.small.bend_all`; only the order of sums differs.
"""

from __future__ import annotations

import time
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ...storage import materialize
from . import small
from .compat import ENDS

#: Edges of a level for each share of its tiles; levels with no more are left to one task.
SHARE = 20_000
#: Edges whose pulls are summed at once.
STRETCH = 4096
PULLS = "level int, stretch int, share int, pairs long, micros long, force binary"


def bend_levels(edges: DataFrame, sizes: dict[int, int], delta: float, m: int, iters: int, step: float, stiffness: float, eps: float) -> tuple[DataFrame, DataFrame]:
    """Curves (level, id, pts) and counters (level, pairs, micros) of levels with ``sizes`` edges.

    edges: level, id, at (place in the level's :func:`small.tile_order`) and ends from left to right.
    """
    shares = F.lit(1)
    for level, n in sizes.items():
        shares = F.when(F.col("level") == level, -(-n // SHARE)).otherwise(shares)
    tasks = 4 * sum(-(-n // SHARE) for n in sizes.values())
    rows, counted = edges.select("level", "id", "at", *ENDS, F.floor(F.col("at") / STRETCH).cast("int").alias("stretch")), None

    def points(part: pd.DataFrame) -> np.ndarray:
        if "p" in part:
            return np.array(part["p"].tolist(), float).reshape(len(part), m + 1, 2)
        return small.lines(part[list(ENDS)].to_numpy(float), m)

    def pull(part: pd.DataFrame) -> pd.DataFrame:
        began = time.perf_counter()
        part = part.sort_values("at", ignore_index=True)
        level, share = int(part["level"].iloc[0]), int(part["share"].iloc[0])
        force, pairs = small.pulls(part[list(ENDS)].to_numpy(float), points(part), delta, eps, share, int(part["shares"].iloc[0]))
        out = [(level, int(s), share, 0, 0, f.tobytes()) for s, f in _stretches(force) if f.any()]
        out.append((level, -1, share, pairs, int((time.perf_counter() - began) * 1e6), None))
        return pd.DataFrame(out, columns=["level", "stretch", "share", "pairs", "micros", "force"])

    def move(part: pd.DataFrame, pulled: pd.DataFrame) -> pd.DataFrame:
        part = part.sort_values("at", ignore_index=True)
        p, force = points(part), 0
        for f in pulled.sort_values("share")["force"] if len(part) else ():
            force = force + np.frombuffer(f, float).reshape(p.shape)
        if len(part):
            k = small.stiff(part[list(ENDS)].to_numpy(float), m, stiffness)
            part["p"] = list(small.moved(p, force + np.zeros_like(p), k, step).reshape(len(p), -1))
        return part.assign(p=part.get("p", pd.Series(dtype=object)))[["level", "id", "at", *ENDS, "stretch", "p"]]

    for _ in range(iters):
        dealt = rows.withColumn("shares", shares).withColumn("share", F.explode(F.sequence(F.lit(0), F.col("shares") - 1))).drop("id", "stretch")
        pulled = materialize(dealt.repartition(tasks, "level", "share").groupBy("level", "share").applyInPandas(pull, PULLS), "pulls")
        counted = pulled.filter("stretch < 0") if counted is None else counted.unionByName(pulled.filter("stretch < 0").withColumn("pairs", F.lit(0).cast("long")))
        by = lambda df: df.groupBy("level", "stretch")
        moved = by(rows).cogroup(by(pulled.filter("stretch >= 0"))).applyInPandas(move, "level int, id long, at long, x1 double, y1 double, x2 double, y2 double, stretch int, p array<double>")
        rows = materialize(moved, "moved")
    return rows.select("level", "id", points_of("p").alias("pts")), counted.groupBy("level").agg(F.sum("pairs").alias("pairs"), F.sum("micros").alias("micros"))


def points_of(flat: str) -> Column:
    """Points from an array x, y, x, y, ... (null: null)."""
    return F.transform(F.sequence(F.lit(0), F.when(F.col(flat).isNotNull(), (F.size(flat) / 2 - 1).cast("int"))), lambda i: F.struct(F.col(flat)[(2 * i).cast("int")].alias("x"), F.col(flat)[(2 * i + 1).cast("int")].alias("y")))


def _stretches(force: np.ndarray) -> Iterator[tuple[int, np.ndarray]]:
    for s in range(0, len(force), STRETCH):
        yield s // STRETCH, force[s : s + STRETCH]
