"""Geometric weights of a fix b between its neighbours a and c: column form and scalar form with equal values.

Lengths are metres, angles radians, areas square millimetres halved from an exact cross product.  A user adds a weight
with :func:`register_weight`.
"""

from __future__ import annotations

import math
from collections.abc import Callable

from pyspark.sql import Column, Window
from pyspark.sql import functions as F

from tracekit.functions import geometry as G

Six = tuple  # ax, ay, bx, by, cx, cy
_COLUMNS: dict[str, Callable] = {}
_SCALARS: dict[str, Callable] = {}


def register_weight(name: str, column_fn: Callable[..., Column], scalar_fn: Callable[..., float]) -> None:
    """Both take ax, ay, bx, by, cx, cy in millimetres."""
    _COLUMNS[name], _SCALARS[name] = column_fn, scalar_fn


def forget_weight(name: str) -> None:
    del _COLUMNS[name], _SCALARS[name]


def names() -> list[str]:
    return sorted(_COLUMNS)


def column(name: str, *p) -> Column:
    return _COLUMNS[name](*p)


def scalar(name: str) -> Callable[..., float]:
    return _SCALARS[name]


def _legs(ax, ay, bx, by, cx, cy):
    return G.distance_m(ax, ay, bx, by), G.distance_m(bx, by, cx, cy)


def angular(*p) -> Column:
    """Corner-keeping: both leg lengths times the cube of the turning angle."""
    s1, s2 = _legs(*p)
    angle = G.turning_angle(*p)
    return s1 * s2 * angle * angle * angle


def area(*p) -> Column:
    return F.abs(G.cross_mm2(*p)) / 2.0


def norm_linear(*p) -> Column:
    s1, s2 = _legs(*p)
    return F.when(s1 + s2 > 0, s1 * s2 * G.turning_angle(*p) / (s1 + s2)).otherwise(0.0)


def height(*p) -> Column:
    """Distance of b from the line a-c, in metres; from a where a and c coincide."""
    ax, ay, bx, by, cx, cy = p
    base = G.distance_m(ax, ay, cx, cy)
    return F.when(base > 0, F.abs(G.cross_mm2(*p)) / (base * 1e6)).otherwise(G.distance_m(ax, ay, bx, by))


def length_biased(*p) -> Column:
    s1, s2 = _legs(*p)
    return F.when(s1 + s2 > 0, s1 * s2 / (s1 + s2)).otherwise(0.0)


def _dist(ax, ay, bx, by) -> float:
    dx, dy = float(bx - ax), float(by - ay)
    return math.sqrt(dx * dx + dy * dy) / 1000.0


def _angle(ax, ay, bx, by, cx, cy) -> float:
    ux, uy, vx, vy = bx - ax, by - ay, cx - bx, cy - by
    return abs(math.atan2(float(ux * vy - uy * vx), float(ux * vx + uy * vy)))


def _cross(ax, ay, bx, by, cx, cy) -> int:
    return (bx - ax) * (cy - ay) - (by - ay) * (cx - ax)


def _angular(*p) -> float:
    t = _angle(*p)
    return _dist(*p[:4]) * _dist(*p[2:]) * t * t * t


def _norm_linear(*p) -> float:
    s1, s2 = _dist(*p[:4]), _dist(*p[2:])
    return s1 * s2 * _angle(*p) / (s1 + s2) if s1 + s2 > 0 else 0.0


#: What register_weight gives for "norm_linear" unless a user replaces it; kernels have it inlined.
NORM_LINEAR = _norm_linear


def _height(ax, ay, bx, by, cx, cy) -> float:
    base = _dist(ax, ay, cx, cy)
    return abs(_cross(ax, ay, bx, by, cx, cy)) / (base * 1e6) if base > 0 else _dist(ax, ay, bx, by)


def _length_biased(*p) -> float:
    s1, s2 = _dist(*p[:4]), _dist(*p[2:])
    return s1 * s2 / (s1 + s2) if s1 + s2 > 0 else 0.0


register_weight("angular", angular, _angular)
register_weight("area", area, lambda *p: abs(_cross(*p)) / 2.0)
register_weight("norm_linear", norm_linear, _norm_linear)
register_weight("height", height, _height)
register_weight("length_biased", length_biased, _length_biased)


def combine(wg: Column, wr: Column, mode: str = "product", lam: float = 0.5) -> Column:
    """Joint weight: product, min, sum or geometric (wg^(1-lam) * wr^lam).  A null reliability counts as 1."""
    wr = F.coalesce(wr, F.lit(1.0))
    return {"product": wg * wr, "min": F.least(wg, wr), "sum": (1 - lam) * wg + lam * wr, "geometric": F.pow(wg, F.lit(1 - lam)) * F.pow(wr, F.lit(lam))}[mode]


def combine_ranks(wg: str, wr: str, lam: float = 0.5, keys=("traj_id",)) -> Column:
    """Joint weight (1-lam) * rank of wg + lam * rank of wr, both ranks within the trip, scaled to 0..1; needs the whole
    trip, hence for weights known up front.
    """
    rank = lambda c: F.percent_rank().over(Window.partitionBy(*keys).orderBy(c))
    return (1 - lam) * rank(wg) + lam * rank(wr)


def combine_scalar(mode: str = "product", lam: float = 0.5) -> Callable[[float, float], float]:
    return {"product": lambda g, r: g * r, "min": min, "sum": lambda g, r: (1 - lam) * g + lam * r, "geometric": lambda g, r: g ** (1 - lam) * r**lam}[mode]
