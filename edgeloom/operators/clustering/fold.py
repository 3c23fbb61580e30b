"""The exact sequential fold: edges one by one, centres moving after each, one group per level.

For small batches (the paper-size ones of a few thousand edges) and as a test of the bulk rounds.
"""

from __future__ import annotations

from collections import defaultdict

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import by_level

SCHEMA = "level int, edge_id long, c_l long, c_r long, how string"


class Fold:
    """Clusters in a grid and super edges by cell pair; ``freeze`` keeps centres where they were founded."""

    def __init__(self, rho: float, rule: str = "edge_aware", freeze: bool = False):
        self.rho, self.rule, self.freeze = rho, rule, freeze
        self.sums: dict[int, list[float]] = {}
        self.at: dict[int, tuple[float, float]] = {}
        self.grid: dict[tuple[int, int], set[int]] = defaultdict(set)
        self.links: dict[tuple[int, int], int] = defaultdict(int)
        self.work = 0

    def _cell(self, x: float, y: float) -> tuple[int, int]:
        return int(x // self.rho), int(y // self.rho)

    def near(self, x: float, y: float) -> list[tuple[float, int]]:
        gx, gy = self._cell(x, y)
        out = []
        for i in (gx - 1, gx, gx + 1):
            for j in (gy - 1, gy, gy + 1):
                for c in self.grid.get((i, j), ()):
                    self.work += 1
                    cx, cy = self.at[c]
                    d2 = (x - cx) * (x - cx) + (y - cy) * (y - cy)
                    if d2 <= self.rho * self.rho:
                        out.append((d2, c))
        return sorted(out)

    def found(self, key: int, x: float, y: float) -> None:
        self.sums[key], self.at[key] = [0.0, 0.0, 0], (x, y)
        self.grid[self._cell(x, y)].add(key)

    def join(self, c: int, x: float, y: float) -> None:
        s = self.sums[c]
        s[0], s[1], s[2] = s[0] + x, s[1] + y, s[2] + 1
        if not self.freeze:
            old, new = self._cell(*self.at[c]), (s[0] / s[2], s[1] / s[2])
            self.at[c] = new
            if self._cell(*new) != old:
                self.grid[old].discard(c)
                self.grid[self._cell(*new)].add(c)

    def add(self, edge_id: int, x1: float, y1: float, x2: float, y2: float) -> tuple[int, int, str]:
        if (x1 - x2) ** 2 + (y1 - y2) ** 2 <= self.rho * self.rho:
            x, y = (x1 + x2) / 2, (y1 + y2) / 2
            near = self.near(x, y)
            if not near:
                self.found(edge_id * 4 + 2, x, y)
                near = [(0.0, edge_id * 4 + 2)]
            self.join(near[0][1], x, y)
            return near[0][1], near[0][1], "short"
        left = self.near(x1, y1)
        if not left:
            self.found(edge_id * 4, x1, y1)
            left = [(0.0, edge_id * 4)]
        right = self.near(x2, y2)
        if not right:
            self.found(edge_id * 4 + 1, x2, y2)
            right = [(0.0, edge_id * 4 + 1)]
        a, b, how = left[0][1], right[0][1], "nearest"
        if self.rule == "edge_aware":
            known = [(dl + dr, min(p, q), max(p, q), p, q) for dl, p in left for dr, q in right if p != q and (min(p, q), max(p, q)) in self.links]
            self.work += len(left) * len(right)
            if known:
                *_, a, b = min(known)
                how = "matched"
        if a == b:
            how = "absorbed"
        else:
            self.links[min(a, b), max(a, b)] += 1
        self.join(a, x1, y1)
        self.join(b, x2, y2)
        return a, b, how


    def load(self, clusters: pd.DataFrame, links: pd.DataFrame) -> None:
        """Continue from a state."""
        for c, sx, sy, n in zip(clusters["a"].tolist(), clusters["sx"].tolist(), clusters["sy"].tolist(), clusters["n"].tolist()):
            self.sums[c], self.at[c] = [sx, sy, n], (sx / n, sy / n)
            self.grid[self._cell(sx / n, sy / n)].add(c)
        for a, b in zip(links["a"].tolist(), links["b"].tolist()):
            self.links[a, b] += 1


def fold_batch(batch: DataFrame, clusters: DataFrame, super_edges: DataFrame, levels: DataFrame, rule: str = "edge_aware") -> DataFrame:
    """Assignments of a batch by the exact fold, continuing from the state: one job, one group per level.

    For batches of the sizes that progressive slices have; :mod:`.bulk` is the way for larger ones.
    """
    order = ["t", "edge_id"] if "t" in batch.columns else ["edge_id"]
    ranked = batch.select("edge_id", "x1", "y1", "x2", "y2", *[c for c in order if c != "edge_id"]).crossJoin(F.broadcast(levels))
    none = F.lit(None).cast("long")
    held = clusters.select("level", F.col("cluster_id").alias("a"), none.alias("b"), "sx", "sy", "n").unionByName(super_edges.select("level", F.col("c_lo").alias("a"), F.col("c_hi").alias("b"), F.lit(0.0).alias("sx"), F.lit(0.0).alias("sy"), F.lit(0).cast("long").alias("n")))

    def run(rows: pd.DataFrame, kept: pd.DataFrame) -> pd.DataFrame:
        if rows.empty:
            return pd.DataFrame({"level": [], "edge_id": [], "c_l": [], "c_r": [], "how": []})
        rows = rows.sort_values(order)
        fold = Fold(float(rows["rho"].iloc[0]), rule)
        links = kept["b"].notna()
        fold.load(kept[~links], kept[links].astype({"b": "int64"}))
        out = [(int(r.level), int(r.edge_id), *fold.add(int(r.edge_id), r.x1, r.y1, r.x2, r.y2)) for r in rows.itertuples(index=False)]
        return pd.DataFrame(out, columns=["level", "edge_id", "c_l", "c_r", "how"])

    return by_level(ranked).groupBy("level").cogroup(by_level(held).groupBy("level")).applyInPandas(run, SCHEMA)


def fold_edges(edges: DataFrame, levels: DataFrame, rule: str = "edge_aware", freeze: bool = False) -> DataFrame:
    """Assignments of the fold over all edges in (t, edge_id) order (edge_id order where there is no t)."""
    order = ["t", "edge_id"] if "t" in edges.columns else ["edge_id"]
    ranked = edges.select("edge_id", "x1", "y1", "x2", "y2", *[c for c in order if c != "edge_id"]).crossJoin(F.broadcast(levels))

    def run(rows: pd.DataFrame) -> pd.DataFrame:
        rows = rows.sort_values(order)
        fold = Fold(float(rows["rho"].iloc[0]), rule, freeze)
        out = [(int(r.level), int(r.edge_id), *fold.add(int(r.edge_id), r.x1, r.y1, r.x2, r.y2)) for r in rows.itertuples(index=False)]
        return pd.DataFrame(out, columns=["level", "edge_id", "c_l", "c_r", "how"])

    return by_level(ranked).groupBy("level").applyInPandas(run, SCHEMA)
