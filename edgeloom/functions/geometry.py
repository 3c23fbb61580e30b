"""Planar geometry as Column expressions: everything here stays inside code generation or native lambdas."""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F

Num = Column | float | str


def _c(x: Num) -> Column:
    return F.col(x) if isinstance(x, str) else x if isinstance(x, Column) else F.lit(float(x))


def dist2(x1: Num, y1: Num, x2: Num, y2: Num) -> Column:
    dx, dy = _c(x1) - _c(x2), _c(y1) - _c(y2)
    return dx * dx + dy * dy


def cell_of(v: Num, size: Num) -> Column:
    return F.floor(_c(v) / _c(size)).cast("long")


def radius_for_level(level: Column) -> Column:
    """Planar radius rule of the test networks: 64 / 2**level degrees."""
    return F.lit(64.0) / F.pow(F.lit(2.0), level)


def radius_for_zoom(zoom: int, pixels: float = 40.0, extent: float = 256.0) -> float:
    """Radius in web-mercator units for a radius in pixels on tiles of ``extent`` pixels."""
    return pixels / (extent * 2**zoom)


def to_mercator(lon: Num, lat: Num) -> tuple[Column, Column]:
    s = F.sin(F.radians(_c(lat)))
    y = F.lit(0.5) - F.lit(0.25) * F.ln((1 + s) / (1 - s)) / F.lit(math.pi)
    return _c(lon) / 360.0 + 0.5, F.greatest(F.lit(0.0), F.least(F.lit(1.0), y))


def from_mercator(x: Num, y: Num) -> tuple[Column, Column]:
    return (_c(x) - 0.5) * 360.0, F.degrees(2 * F.atan(F.exp((F.lit(0.5) - _c(y)) * F.lit(2 * math.pi))) - F.lit(math.pi / 2))


def in_box(x: Num, y: Num, box: tuple[float, float, float, float]) -> Column:
    """Point in a closed box (x_lo, y_lo, x_hi, y_hi); flat columns, so Parquet statistics prune."""
    return _c(x).between(box[0], box[2]) & _c(y).between(box[1], box[3])


def crosses_box(x1: Num, y1: Num, x2: Num, y2: Num, box: tuple[float, float, float, float]) -> Column:
    """Whether a segment has a point in a closed box: parameter intervals of the two slabs overlap."""
    lo, hi = F.lit(0.0), F.lit(1.0)
    ok = F.lit(True)
    for a, b, near, far in ((_c(x1), _c(x2), box[0], box[2]), (_c(y1), _c(y2), box[1], box[3])):
        d = b - a
        flat = d == 0
        step = F.when(flat, F.lit(1.0)).otherwise(d)
        t1, t2 = (F.lit(float(near)) - a) / step, (F.lit(float(far)) - a) / step
        lo = F.greatest(lo, F.when(flat, F.lit(0.0)).otherwise(F.least(t1, t2)))
        hi = F.least(hi, F.when(flat, F.lit(1.0)).otherwise(F.greatest(t1, t2)))
        ok = ok & (~flat | a.between(near, far))
    return ok & (lo <= hi)


def orient(x1: Num, y1: Num, x2: Num, y2: Num) -> tuple[Column, Column, Column, Column]:
    """Ends from left to right (bottom to top where x is equal), so averages of like edges don't cancel."""
    flip = (_c(x1) > _c(x2)) | ((_c(x1) == _c(x2)) & (_c(y1) > _c(y2)))
    pick = lambda a, b: F.when(flip, _c(b)).otherwise(_c(a))
    return pick(x1, x2), pick(y1, y2), pick(x2, x1), pick(y2, y1)


# --- compatibility of two edges p = (x1, y1, x2, y2) and q = (u1, v1, u2, v2) -------------------------------

Edge = tuple[Num, Num, Num, Num]


def _length(e: Edge) -> Column:
    return F.sqrt(dist2(*e))


def c_angle(p: Edge, q: Edge) -> Column:
    """|cos| of the angle between the edges."""
    dot = (_c(p[2]) - _c(p[0])) * (_c(q[2]) - _c(q[0])) + (_c(p[3]) - _c(p[1])) * (_c(q[3]) - _c(q[1]))
    return F.abs(dot) / (_length(p) * _length(q))


def c_length(p: Edge, q: Edge) -> Column:
    a, b = _length(p), _length(q)
    mean = (a + b) / 2
    return F.lit(2.0) / (mean / F.least(a, b) + F.greatest(a, b) / mean)


def _middle(e: Edge) -> tuple[Column, Column]:
    return (_c(e[0]) + _c(e[2])) / 2, (_c(e[1]) + _c(e[3])) / 2


def c_position(p: Edge, q: Edge) -> Column:
    mean = (_length(p) + _length(q)) / 2
    return mean / (mean + F.sqrt(dist2(*_middle(p), *_middle(q))))


def visibility_from_middles(ax: Num, ay: Num, bx: Num, by: Num, gx: Num, gy: Num) -> Column:
    """Visibility of two edges by their vectors (a, b) and the gap g between their middles.

    Projected on one edge's line, the other's middle is off by |g . a| and its extent is |a . b| (both in units of
    |a| squared, which cancel), so the smaller of the two views is that with the larger offset.
    """
    gap = F.greatest(F.abs(_c(gx) * _c(ax) + _c(gy) * _c(ay)), F.abs(_c(gx) * _c(bx) + _c(gy) * _c(by)))
    return F.greatest(F.lit(0.0), 1 - 2 * gap / F.abs(_c(ax) * _c(bx) + _c(ay) * _c(by)))


def c_visibility(p: Edge, q: Edge) -> Column:
    """The smaller share of one edge that is seen when the other's ends are projected on its line."""
    (px, py), (qx, qy) = _middle(p), _middle(q)
    return visibility_from_middles(_c(p[2]) - _c(p[0]), _c(p[3]) - _c(p[1]), _c(q[2]) - _c(q[0]), _c(q[3]) - _c(q[1]), px - qx, py - qy)


def compat(p: Edge, q: Edge) -> Column:
    """Product of the four terms, in [0, 1]; 0 where an edge has no length or the edges are perpendicular."""
    flat = (dist2(*p) == 0) | (dist2(*q) == 0)
    angle = c_angle(p, q)
    return F.when(flat, F.lit(0.0)).when(angle < 1e-12, F.lit(0.0)).otherwise(angle * c_length(p, q) * c_position(p, q) * c_visibility(p, q))


def least_length_ratio(delta: float) -> float:
    """Smallest ratio of lengths for which the length term alone can reach ``delta``."""
    lo, hi = 0.0, 1.0
    for _ in range(60):
        mid = (lo + hi) / 2
        mean = (1 + mid) / 2
        lo, hi = (mid, hi) if 2 / (mean / max(mid, 1e-300) + 1 / mean) < delta else (lo, mid)
    return hi


# --- polylines: array<struct<x, y>> of m + 1 points ------------------------------------------------------

POINT = "struct<x: double, y: double>"


def point(x: Column, y: Column) -> Column:
    return F.struct(x.alias("x"), y.alias("y"))


def subdivide(e: Edge, m: int) -> Column:
    """A straight edge as m + 1 points."""
    x1, y1, x2, y2 = map(_c, e)
    return F.transform(F.sequence(F.lit(0), F.lit(m)), lambda i: point(x1 + (x2 - x1) * i.cast("double") / m, y1 + (y2 - y1) * i.cast("double") / m))


def refine(pts: Column) -> Column:
    """Twice as many segments: every point and the middle to the next."""
    n = F.size(pts)
    return F.transform(F.sequence(F.lit(0), 2 * n - 2), lambda i: F.when(i % 2 == 0, pts[(i / 2).cast("int")]).otherwise(point((pts[((i - 1) / 2).cast("int")]["x"] + pts[((i + 1) / 2).cast("int")]["x"]) / 2, (pts[((i - 1) / 2).cast("int")]["y"] + pts[((i + 1) / 2).cast("int")]["y"]) / 2)))


def spring(pts: Column, i: Column, stiffness: Column) -> tuple[Column, Column]:
    """Pull of the two neighbours on inner point i."""
    a, p, b = pts[i - 1], pts[i], pts[i + 1]
    return stiffness * ((a["x"] - p["x"]) + (b["x"] - p["x"])), stiffness * ((a["y"] - p["y"]) + (b["y"] - p["y"]))


def electro(p: Column, q: Column, weight: Column, eps: float) -> tuple[Column, Column]:
    """Unit vector from p to q over their distance, times ``weight``; nothing below ``eps``."""
    dx, dy = q["x"] - p["x"], q["y"] - p["y"]
    d2 = dx * dx + dy * dy
    near = d2 < eps * eps
    scale = F.when(near, F.lit(0.0)).otherwise(weight / F.when(near, F.lit(1.0)).otherwise(d2))
    return dx * scale, dy * scale
