"""Thinning of traces: one exchange by trip, then one Arrow kernel call per trip.

Only keys, seq, coordinates and the reliability column cross to Python.  Trips should be bounded first
(:func:`tracekit.operators.trips.split_trips`, :func:`~tracekit.operators.trips.cap_trips`).
"""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tracekit.functions import weights as W
from tracekit.operators import kernels as K

COUNTERS = ("weights", "pops", "vetoes", "crossing_tests")
_PLACED = ("seq", "t_s", "x_mm", "y_mm")


def _run(df: DataFrame, keys, kernel, rel: str | None, output: str) -> DataFrame:
    keys, carried = list(keys), [c for c in _PLACED if c in df.columns]
    rows = df.where("x_mm is not null and y_mm is not null").select(*keys, *carried, *([F.col(rel).alias("_rel")] if rel else []))
    kinds = {c: rows.schema[c].dataType.simpleString() for c in [*keys, *carried]}

    def f(table: pa.Table) -> pa.Table:
        table = table.sort_by("seq")
        kept, log, cost = kernel(table["x_mm"].to_pylist(), table["y_mm"].to_pylist(), table["_rel"].to_pylist() if rel else None)
        if output == "kept":
            return table.select([*keys, *carried]).take(pa.array(kept, pa.int64()))
        first = table.select(keys).slice(0, 1)
        if output == "log":
            out = first.take(pa.array([0] * len(log), pa.int64()))
            seq = table["seq"].to_pylist()
            for name, values in (("step", range(1, len(log) + 1)), ("dropped_seq", (seq[i] for i, _ in log)), ("arrivals", (a for _, a in log))):
                out = out.append_column(name, pa.array(list(values), pa.int64()))
            return out
        for name, value in (("n_in", table.num_rows), ("n_kept", len(kept)), *((c, cost[c]) for c in COUNTERS)):
            first = first.append_column(name, pa.array([value], pa.int64()))
        return first

    key_ddl = ", ".join(f"{k} {kinds[k]}" for k in keys)
    ddl = {"kept": ", ".join(f"{k} {v}" for k, v in kinds.items()), "log": f"{key_ddl}, step long, dropped_seq long, arrivals long", "cost": ", ".join([key_ddl, "n_in long", "n_kept long", *(f"{c} long" for c in COUNTERS)])}[output]
    return rows.groupBy(*keys).applyInArrow(f, ddl)


def thin_incremental(df: DataFrame, pct: float = 0, weight: str = "norm_linear", rel: str | None = None, mode: str = "product", capacity: int | None = None, keys=("traj_id",), output: str = "kept") -> DataFrame:
    """Growing-window thinning.  output: 'kept' fixes, 'log' of drops, or 'cost' counters per trip."""
    joint = W.combine_scalar(mode)
    return _run(df, keys, lambda x, y, r: K.incremental(x, y, pct, weight, r, joint, capacity), rel, output)


def thin_sliding(df: DataFrame, pct: float = 0, window: int = 16, weight: str = "norm_linear", rel: str | None = None, mode: str = "product", capacity: int | None = None, keys=("traj_id",), output: str = "kept") -> DataFrame:
    joint = W.combine_scalar(mode)
    return _run(df, keys, lambda x, y, r: K.sliding(x, y, pct, window, weight, r, joint, capacity), rel, output)


def thin_global(df: DataFrame, pct: float, weight: str = "norm_linear", rel: str | None = None, mode: str = "product", topology: str = "strict", keys=("traj_id",), output: str = "kept") -> DataFrame:
    joint = W.combine_scalar(mode)
    return _run(df, keys, lambda x, y, r: K.global_(x, y, pct, weight, r, joint, topology), rel, output)


def spatial_sample(df: DataFrame, min_dist_m: float, keys=("traj_id",)) -> DataFrame:
    return _run(df, keys, lambda x, y, r: (K.spatial(x, y, min_dist_m), [], {}), None, "kept")


def spatial_sample_to_ratio(df: DataFrame, pct: float, keys=("traj_id",)) -> DataFrame:
    """Spatial sampling whose threshold leaves as many fixes as thinning by pct would."""
    return _run(df, keys, lambda x, y, r: (K.spatial_to_count(x, y, K.keep_count(len(x), pct)), [], {}), None, "kept")


def raw(df: DataFrame) -> DataFrame:
    return df


def thin_sliding_fold(df: DataFrame, pct: int, window: int, keys=("traj_id",)) -> DataFrame:
    """Sliding-window thinning by triangle area as one JVM fold over each trip's ordered array (no Python).

    The fold's state is an array of what is kept, so this suits short trips; equal to the kernel for any input.
    """
    point = F.array_sort(F.collect_list(F.struct("seq", "x_mm", "y_mm")))
    arrays = df.groupBy(*keys).agg(point.alias("p"))
    step = f"""
    aggregate(p, named_struct('n', 0L, 'k', array_except(p, p)), (s, e) -> named_struct('n', s.n + 1, 'k',
      case when s.n >= 2 and size(s.k) + 1 > greatest(2L, (s.n + 1) * {100 - pct} div 100) then
        aggregate(array(concat(s.k, array(e))), s.k, (ignored, q) ->
          array_except(q, array(q[cast(array_min(transform(sequence(greatest(1, size(q) - {window}), size(q) - 2),
            i -> named_struct('w', abs((q[i].x_mm - q[i-1].x_mm) * (q[i+1].y_mm - q[i-1].y_mm) - (q[i].y_mm - q[i-1].y_mm) * (q[i+1].x_mm - q[i-1].x_mm)), 'i', i))).i as int)])))
      else concat(s.k, array(e)) end), s -> s.k)"""
    return arrays.select(*keys, F.explode(F.expr(step)).alias("f")).select(*keys, "f.seq", "f.x_mm", "f.y_mm")


def self_intersections(df: DataFrame, algo: str = "grid", keys=("traj_id",), cell_m: int = 200) -> DataFrame:
    """(keys, i, j): seq of the first fixes of two non-adjacent legs that cross.

    'grid': one kernel per trip; 'sweep': the same by a plane sweep.  'cells': legs spread over grid cells and joined on the cell, all in the JVM, for
    traces too long for one kernel.  'naive': all pairs of one trip, for comparison on small data only.
    """
    keys = list(keys)
    if algo in ("grid", "sweep"):
        crossings = K.self_crossings if algo == "grid" else K.sweep_crossings
        rows = df.select(*keys, "seq", "x_mm", "y_mm")

        def f(table: pa.Table) -> pa.Table:
            table = table.sort_by("seq")
            seq = table["seq"].to_pylist()
            pairs = crossings(table["x_mm"].to_pylist(), table["y_mm"].to_pylist())
            out = table.select(keys).slice(0, 1).take(pa.array([0] * len(pairs), pa.int64()))
            return out.append_column("i", pa.array([seq[i] for i, _ in pairs], pa.int64())).append_column("j", pa.array([seq[j] for _, j in pairs], pa.int64()))

        return rows.groupBy(*keys).applyInArrow(f, ", ".join([*(f"{k} {rows.schema[k].dataType.simpleString()}" for k in keys), "i long", "j long"]))
    from pyspark.sql import Window

    w = Window.partitionBy(*keys).orderBy("seq")
    legs = df.select(*keys, F.col("seq").alias("s"), F.row_number().over(w).alias("r"), F.col("x_mm").alias("ax"), F.col("y_mm").alias("ay"), F.lead("x_mm").over(w).alias("bx"), F.lead("y_mm").over(w).alias("by")).where("bx is not null")
    a, on = legs, [*keys]
    if algo == "cells":
        size = cell_m * 1000
        for axis in "xy":
            a = a.withColumn(f"c{axis}", F.explode(F.sequence(F.expr(f"floor(least(a{axis}, b{axis}) / {size})"), F.expr(f"floor(greatest(a{axis}, b{axis}) / {size})"))))
        on += ["cx", "cy"]
    b = a.select(*on, *(F.col(c).alias(f"{c}2") for c in ("s", "r", "ax", "ay", "bx", "by")))
    o1, o2 = (f"((bx-ax)*({q}y2-ay) - (by-ay)*({q}x2-ax))" for q in "ab")
    o3, o4 = (f"((bx2-ax2)*({q}y-ay2) - (by2-ay2)*({q}x-ax2))" for q in "ab")
    proper = f"(({o1} > 0 and {o2} < 0) or ({o1} < 0 and {o2} > 0)) and (({o3} > 0 and {o4} < 0) or ({o3} < 0 and {o4} > 0))"
    over = " or ".join(f"greatest(least(a{c}, b{c}), least(a{c}2, b{c}2)) < least(greatest(a{c}, b{c}), greatest(a{c}2, b{c}2))" for c in "xy")
    flat = f"{o1} = 0 and {o2} = 0 and {o3} = 0 and {o4} = 0 and (ax <> bx or ay <> by) and (ax2 <> bx2 or ay2 <> by2) and ({over})"
    return a.join(b, on).where(f"r2 > r + 1 and (({proper}) or ({flat}))").select(*keys, F.col("s").alias("i"), F.col("s2").alias("j")).distinct()
