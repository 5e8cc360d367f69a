"""Cutting, resampling and profiling of traces."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def split_trips(df: DataFrame, gap_s: float, keys=("traj_id",)) -> DataFrame:
    """Adds trip_id: a new trip starts where the time since the previous fix exceeds gap_s."""
    w = Window.partitionBy(*keys).orderBy("seq")
    new = F.when(F.col("t_s") - F.lag("t_s").over(w) > gap_s, 1).otherwise(0)
    return df.withColumn("_new", new).withColumn("trip_id", F.sum("_new").over(w).cast("int")).drop("_new")


def cap_trips(df: DataFrame, max_fixes: int, keys=("traj_id",)) -> DataFrame:
    """Adds part_id: consecutive pieces of at most max_fixes, so that no kernel holds an unbounded trip.  Successive
    pieces share a fix (it comes twice), so paths of the pieces meet; thin by (keys, part_id) and drop repeats of
    (keys, seq) afterwards.
    """
    w = Window.partitionBy(*keys).orderBy("seq")
    at = F.row_number().over(w) - 1
    own = F.expr(f"_at div {max_fixes - 1}").cast("int")
    both = F.when((F.col("_at") % (max_fixes - 1) == 0) & (F.col("_at") > 0), F.array(own - 1, own)).otherwise(F.array(own))
    return df.withColumn("_at", at).withColumn("part_id", F.explode(both)).drop("_at")


def select_fixes(df: DataFrame, vehicles=None, since=None, until=None, box=None) -> DataFrame:
    """Fixes of some vehicles, of since <= ts < until, and inside box (x0, y0, x1, y1 in mm, borders included); each
    condition is a plain filter that reaches the scan.
    """
    if vehicles is not None:
        df = df.where(F.col("traj_id").isin(list(vehicles)))
    if since is not None:
        df = df.where(F.col("ts") >= F.lit(since).cast("timestamp"))
    if until is not None:
        df = df.where(F.col("ts") < F.lit(until).cast("timestamp"))
    if box is not None:
        df = df.where(F.col("x_mm").between(box[0], box[2]) & F.col("y_mm").between(box[1], box[3]))
    return df


def resample(df: DataFrame, every_s: float) -> DataFrame:
    """The fixes whose time is a whole multiple of the interval; a filter, no exchange.  For traces with a regular
    interval that divides every_s; see :func:`resample_first` for others.
    """
    return df.where(F.pmod(F.col("t_s"), F.lit(float(every_s))) == 0)


def resample_first(df: DataFrame, every_s: float, keys=("traj_id",)) -> DataFrame:
    """The first fix of every time bucket, for irregular traces."""
    w = Window.partitionBy(*keys, F.floor(F.col("t_s") / every_s)).orderBy("seq")
    return df.withColumn("_first", F.row_number().over(w)).where("_first = 1").drop("_first")


def profile(df: DataFrame, gap_s: float = 5.0) -> DataFrame:
    """Per trace: fixes, duration, area, median interval and recording gaps."""
    w = Window.partitionBy("traj_id").orderBy("seq")
    steps = df.select("traj_id", "t_s", "x_mm", "y_mm", (F.col("t_s") - F.lag("t_s").over(w)).alias("step"))
    return steps.groupBy("traj_id").agg(
        F.count(F.lit(1)).alias("n_fixes"), F.round(F.max("t_s") - F.min("t_s"), 6).alias("duration_s"),
        F.round((F.max("x_mm") - F.min("x_mm")) / 1e6, 6).alias("width_km"), F.round((F.max("y_mm") - F.min("y_mm")) / 1e6, 6).alias("height_km"),
        F.round(F.median("step"), 6).alias("median_step_s"), F.coalesce(F.sum(F.when(F.col("step") > gap_s, 1)), F.lit(0)).alias("n_gaps"),
    )


def advise_ratio(profile_df: DataFrame, sparse_step_s: float = 10.0, dense_pct: int = 90, sparse_pct: int = 30) -> DataFrame:
    """A compression ratio per trace: thinning pays on dense traces only."""
    return profile_df.withColumn("advised_pct", F.when(F.col("median_step_s") > sparse_step_s, sparse_pct).otherwise(dense_pct))
