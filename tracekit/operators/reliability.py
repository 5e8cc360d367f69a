"""Reliability of a fix: how much its density and its speed differ from those of its temporal neighbours.

All measures share one window specification (partition by trip, order by seq), hence one exchange and one sort.
Neighbours are explicit lag/lead columns, which stay in the window operator's cheap offset frames.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from tracekit.functions.geometry import distance_m

LEAST_M, LEAST_GAP = 1e-3, 1e-9


def _window(keys):
    return Window.partitionBy(*keys).orderBy("seq")


def _offsets(k: int) -> list[int]:
    """k/2 fixes before and k/2 after."""
    return [i for i in range(-(k // 2), k // 2 + 1) if i]


def _mean(values: list[Column]) -> Column:
    """Mean over the defined ones; null where none is."""
    n = reduce(lambda a, b: a + b, (F.when(v.isNotNull(), 1).otherwise(0) for v in values))
    total = reduce(lambda a, b: a + b, (F.coalesce(v, F.lit(0.0)) for v in values))
    return F.when(n > 0, total / n)


def density(k: int = 4, keys=("traj_id",)) -> Column:
    """1 / mean distance to the k temporal neighbours, per metre; distances below a millimetre count as one."""
    w = _window(keys)
    gaps = [distance_m(F.col("x_mm"), F.col("y_mm"), F.lag("x_mm", -i).over(w), F.lag("y_mm", -i).over(w)) for i in _offsets(k)]
    return 1.0 / F.greatest(_mean(gaps), F.lit(LEAST_M))


def speed(kp: int = 1, keys=("traj_id",)) -> Column:
    """Mean of distance / interval to the kp predecessors, m/s; equal times are left out; null where none is left."""
    w = _window(keys)
    terms = []
    for i in range(1, kp + 1):
        gap = F.abs(F.col("t_s") - F.lag("t_s", i).over(w))
        terms.append(F.when(gap > 0, distance_m(F.lag("x_mm", i).over(w), F.lag("y_mm", i).over(w), F.col("x_mm"), F.col("y_mm")) / gap))
    return _mean(terms)


def relative(measure: str, k: int = 4, keys=("traj_id",)) -> Column:
    """1 / |measure - mean of the neighbours' measure|; small for outliers; null where either is undefined."""
    w = _window(keys)
    gap = F.abs(F.col(measure) - _mean([F.lag(measure, -i).over(w) for i in _offsets(k)]))
    return F.when(gap.isNotNull(), 1.0 / F.greatest(gap, F.lit(LEAST_GAP)))


def reliability(df: DataFrame, k: int = 4, kp: int = 1, parts=("density", "speed"), keys=("traj_id",)) -> DataFrame:
    """Adds density, speed, w_density, w_speed and w_rel (product of the chosen parts; undefined parts count as 1)."""
    df = df.withColumns({"density": density(k, keys), "speed": speed(kp, keys)})
    df = df.withColumns({"w_density": relative("density", k, keys), "w_speed": relative("speed", k, keys)})
    chosen = [F.coalesce(F.col(f"w_{p}"), F.lit(1.0)) for p in parts]
    return df.withColumn("w_rel", reduce(lambda a, b: a * b, chosen, F.lit(1.0)))
