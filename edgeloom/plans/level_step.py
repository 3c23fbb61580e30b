"""One batch at one level, in one task: clustering, tree refresh, bundling and layers by the sequential rules.

The state of a level is a set of rows of one schema, told apart by ``kind``, so that a batch of a progressive answer is
one Spark job: the rows of the batch and of the state before go in, the rows of the state after come out.

kind      a, b, c                      x1, y1, x2, y2          n, m, o
cluster   cluster                      sums of x, y            ends, of sources, of targets
super     c_lo, c_hi                                           raw edges, forward, backward
drawn     c_lo, c_hi, id               ends as drawn           batch that brought it
node      node, parent, depth          sums of ends            weight (label: kind of node; path)
curve     id, parent, proxy's weight                           batch (pts)
op        layer                                                batch (label: operation and reason)
work      batch                                                value (label: step and counter)
straight  id, -, place in tiles        ends from left to right  (an edge whose curve other tasks make)

The points of a curve leave the task as x, y, x, y, ...; :data:`FLAT` is the schema with these.
Unused numbers are 0, never null: a null would turn a column of ids into floats on its way through pandas.
"""

from __future__ import annotations

import struct
import time
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd

from ..operators.bundling import small
from ..operators.bundling.full import EPS
from ..operators.clustering.fold import Fold

STATE = "kind string, level int, a long, b long, c long, x1 double, y1 double, x2 double, y2 double, n long, m long, o long, label string, path array<long>, pts array<struct<x: double, y: double>>"
FLAT = STATE.replace("array<struct<x: double, y: double>>", "array<double>")
NAMES = [c.strip().split(" ", 1)[0] for c in STATE.replace("x: double, y: double", "").split(", ") if c.strip()]
#: Kinds that the next batch reads.
CARRIED = ("cluster", "super", "drawn", "node")
_MASK = (1 << 64) - 1
_P1, _P2, _P3, _P4, _P5 = 0x9E3779B185EBCA87, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x85EBCA77C2B2AE63, 0x27D4EB2F165667C5


def _hash_long(value: int, seed: int) -> int:
    """64-bit hash of one long as the engine's ``xxhash64`` takes it."""
    rotate = lambda x, r: ((x << r) | (x >> (64 - r))) & _MASK
    h = (seed + _P5 + 8) & _MASK
    h ^= rotate((value & _MASK) * _P2 & _MASK, 31) * _P1 & _MASK
    h = (rotate(h, 27) * _P1 + _P4) & _MASK
    h = (h ^ (h >> 33)) * _P2 & _MASK
    h = (h ^ (h >> 29)) * _P3 & _MASK
    return h ^ (h >> 32)


def pair_id(lo: int, hi: int) -> int:
    """The id of a super edge, equal to :func:`edgeloom.operators.integration.super_edge_id`."""
    h = struct.unpack("<q", struct.pack("<Q", _hash_long(hi, _hash_long(lo, 42))))[0]
    return h % ((1 << 56) - 1) + 1


@dataclass(frozen=True)
class Rules:
    """What a level needs to know of a session's configuration."""

    clusterer: str
    bundler: str
    delta: float
    update: str
    render: str
    m: int
    iters: int
    step: float
    freeze: bool
    strict: bool
    max_children: int | None
    max_depth: int | None
    max_nodes: int | None
    stiffness: float = 0.1
    #: Edges beyond which the full bundler leaves a level's curves to other tasks (None: never).
    spread: int | None = None


def oriented(e: np.ndarray) -> np.ndarray:
    flip = (e[:, 0] > e[:, 2]) | ((e[:, 0] == e[:, 2]) & (e[:, 1] > e[:, 3]))
    return np.where(flip[:, None], e[:, [2, 3, 0, 1]], e)


UNUSED = dict.fromkeys(("a", "b", "c", "n", "m", "o"), 0) | dict.fromkeys(("x1", "y1", "x2", "y2"), 0.0)


_KINDS = dict.fromkeys(("a", "b", "c", "n", "m", "o"), "int64") | dict.fromkeys(("x1", "y1", "x2", "y2"), "float64")


class _Rows:
    """Rows of the state schema, column by column."""

    def __init__(self, level: int):
        self.level, self.columns = level, {c: [] for c in NAMES if c != "level"}

    def add(self, kind: str, many: int, **values) -> None:
        for c, pieces in self.columns.items():
            v = [kind] * many if c == "kind" else values[c] if c in values else [UNUSED.get(c)] * many
            if _KINDS.get(c):
                pieces.append(np.asarray(v, _KINDS[c]))
            else:
                piece = np.empty(many, object)
                piece[:] = v if len(v) == many else list(v)
                pieces.append(piece)

    def frame(self) -> pd.DataFrame:
        out = {}
        for c, pieces in self.columns.items():
            out[c] = np.concatenate(pieces) if pieces else np.empty(0, _KINDS.get(c, object))
            pieces.clear()
        out = pd.DataFrame(out, copy=False)
        out.insert(1, "level", self.level)
        return out


def _values(rows: pd.DataFrame, columns: tuple[str, ...], at_once: int = 10_000) -> Iterator[tuple]:
    """Rows as plain numbers, of which only some exist at a time."""
    arrays = [rows[c].to_numpy() for c in columns]
    for lo in range(0, len(rows), at_once):
        yield from zip(*(a[lo : lo + at_once].tolist() for a in arrays))


def run_level(level: int, rho: float, rows: pd.DataFrame, held: pd.DataFrame, batch: int, rules: Rules) -> pd.DataFrame:
    """State after the batch.  rows: edge_id, x1..y2 in the order of arrival.  held: the state before."""
    clock, spent = time.perf_counter, {}
    t0 = clock()
    kinds = {k: g for k, g in held.groupby("kind")} if len(held) else {}
    none = held.iloc[:0]
    # --- clustering
    old = kinds.get("cluster", none)
    fold = Fold(rho, rules.clusterer, rules.freeze)
    ends = {a: [f, t] for a, f, t in zip(old["a"].tolist(), old["m"].tolist(), old["o"].tolist())}
    before = {}
    if len(old):
        supers = kinds.get("super", none)
        fold.load(old.rename(columns={"x1": "sx", "y1": "sy"}), supers.astype({"a": "int64", "b": "int64"}))
        before = dict(fold.at)
        links = {(a, b): [n, f, r] for a, b, n, f, r in zip(*(supers[c].tolist() for c in ("a", "b", "n", "m", "o")))}
    else:
        links = {}
    how_many = {"short": 0, "matched": 0, "absorbed": 0, "nearest": 0}
    for e, x1, y1, x2, y2 in _values(rows, ("edge_id", "x1", "y1", "x2", "y2")):
        left, right, how = fold.add(e, x1, y1, x2, y2)
        how_many[how] += 1
        ends.setdefault(left, [0, 0])[0] += 1
        ends.setdefault(right, [0, 0])[1] += 1
        if left != right:
            link = links.setdefault((min(left, right), max(left, right)), [0, 0, 0])
            link[0] += 1
            link[1 if left < right else 2] += 1
    at = {c: (s[0] / s[2], s[1] / s[2]) for c, s in fold.sums.items()}
    spent["cluster"] = clock() - t0
    # --- what is drawn, and what of it has shifted
    t0 = clock()
    drawn_rows = kinds.get("drawn", none)
    drawn = {(a, b): (c, o, x1, y1, x2, y2) for a, b, c, o, x1, y1, x2, y2 in zip(*(drawn_rows[k].tolist() for k in ("a", "b", "c", "o", "x1", "y1", "x2", "y2")))}
    first = not len(old)
    now = {pair: (pair_id(*pair), drawn[pair][1] if pair in drawn else batch, *at[pair[0]], *at[pair[1]]) for pair in links}
    if rules.update == "relaxed":
        out = lambda x, y, c: (x - at[c][0]) ** 2 + (y - at[c][1]) ** 2 > rho * rho
        affected = [p for p, d in drawn.items() if out(d[2], d[3], p[0]) or out(d[4], d[5], p[1])]
    else:
        moved = {c for c, xy in before.items() if at[c] != xy}
        affected = [p for p in drawn if p[0] in moved or p[1] in moved]
    changed = [p for p in now if p not in drawn] + affected
    # --- bundling
    keys = changed if rules.bundler != "full" else list(now)
    order = sorted(keys, key=lambda p: now[p][0])
    ids = [now[p][0] for p in order]
    straight = oriented(np.array([now[p][2:] for p in order], float).reshape(-1, 4))
    tree, parents, weights, pairs = None, [0] * len(ids), [0] * len(ids), 0
    if rules.bundler == "tree":
        tree = small.SmallTree(rules.delta, rules.strict, rules.max_children, rules.max_depth)
        nodes = kinds.get("node", none)
        if first:
            tree.build(ids, straight, np.ones(len(ids)))
        else:
            tree.load([(a, b, k, x1, y1, x2, y2, n) for a, b, k, x1, y1, x2, y2, n in zip(*(nodes[c].tolist() for c in ("a", "b", "label", "x1", "y1", "x2", "y2", "n"))) if a != 0])
            for p in affected:
                if drawn[p][0] in tree.leaf:
                    tree.delete(drawn[p][0])
            for i, e in zip(ids, straight):
                if i not in tree.leaf:
                    tree.insert(i, e)
        parents = [tree.parent[i] for i in ids]
        proxy = np.array([tree.sums_of(u) for u in parents], float).reshape(-1, 5)
        weights = proxy[:, 4].astype(np.int64).tolist()
        curves = small.bend(straight, small.edges_of(proxy) if len(proxy) else straight, proxy[:, 4], rules.m, rules.iters, rules.step, rules.stiffness, EPS)
        if rules.max_nodes:
            tree.compact(rules.max_nodes)
    elif rules.bundler == "full" and rules.spread is not None and len(ids) > rules.spread and rules.iters and rules.delta > 0:
        curves = None
    elif rules.bundler == "full":
        curves, pairs = small.bend_all(straight, rules.delta, rules.m, rules.iters, rules.step, rules.stiffness, EPS)
    else:
        curves = small.lines(straight, rules.m)
    spent["bundle"] = clock() - t0
    # --- layers and the state after
    t0 = clock()
    out = _Rows(level)
    c = list(fold.sums)
    out.add("cluster", len(c), a=c, x1=[fold.sums[k][0] for k in c], y1=[fold.sums[k][1] for k in c], n=[fold.sums[k][2] for k in c], m=[ends[k][0] for k in c], o=[ends[k][1] for k in c])
    out.add("super", len(links), a=[p[0] for p in links], b=[p[1] for p in links], n=[v[0] for v in links.values()], m=[v[1] for v in links.values()], o=[v[2] for v in links.values()], c=[now[p][1] for p in links])
    fresh = set(changed)
    shown = {p: now[p] if rules.update != "relaxed" or p in fresh else drawn[p] for p in now}
    out.add("drawn", len(shown), a=[p[0] for p in shown], b=[p[1] for p in shown], c=[v[0] for v in shown.values()], o=[v[1] for v in shown.values()], **{k: [v[i] for v in shown.values()] for i, k in enumerate(("x1", "y1", "x2", "y2"), 2)})
    if tree is not None:
        nodes = tree.rows()
        out.add("node", len(nodes), a=[r[0] for r in nodes], b=[r[1] or 0 for r in nodes], label=[r[2] for r in nodes], c=[r[3] for r in nodes], path=[r[4] for r in nodes], n=[r[9] for r in nodes], **{k: [r[i] for r in nodes] for i, k in enumerate(("x1", "y1", "x2", "y2"), 5)})
    if curves is None:
        place = small.tile_order(straight)
        out.add("straight", len(ids), a=np.array(ids, np.int64)[place].tolist(), c=range(len(ids)), **{k: straight[place, i].tolist() for i, k in enumerate(("x1", "y1", "x2", "y2"))})
    else:
        out.add("curve", len(ids), a=ids, b=parents, c=weights, n=[batch] * len(ids), pts=list(curves.reshape(len(ids), 2 * (rules.m + 1))))
    layers = sorted({d[1] for d in (drawn.values() if rules.render == "scratch" else (drawn[p] for p in affected)) if d[1] < batch})
    why = "scratch" if rules.render == "scratch" else "shifted"
    ops = [(k, f"{op}|{why}") for op in ("hide", "redraw") for k in layers] + ([(batch, "draw|new")] if now else [])
    out.add("op", len(ops), a=[k for k, _ in ops], label=[s for _, s in ops], n=[batch] * len(ops))
    spent["emit"] = clock() - t0
    counts = {"query rows": len(rows), "cluster candidates": fold.work, "cluster clusters": len(c), "cluster super_edges": len(links), "bundle curves": len(ids), "bundle pairs": pairs, "bundle visited": tree.work if tree else 0, "bundle nodes": tree.size() if tree else 0, "bundle splits": tree.splits if tree else 0, "emit affected": len(affected), "emit redrawn_layers": len(layers), "emit moved": sum(at[k] != xy for k, xy in before.items())}
    if curves is None:
        counts.pop("bundle pairs")
    counts |= {f"cluster {k}": v for k, v in how_many.items()}
    counts |= {f"{k} micros": int(v * 1e6) for k, v in spent.items()}
    out.add("work", len(counts), a=[batch] * len(counts), label=list(counts), n=list(counts.values()))
    return out.frame()
