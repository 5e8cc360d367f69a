"""Relational helpers around traces: as-of and interval joins, multisets, top-k, roll-ups."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf
from pyspark.sql.types import DoubleType


def asof_join(left: DataFrame, right: DataFrame, keys, left_ts: str, right_ts: str, columns) -> DataFrame:
    """For every left row the last right row at or before its time, by a union and one window (one exchange)."""
    keys, columns = list(keys), list(columns)
    packed = F.struct(*[F.col(c) for c in columns])
    kind = right.select(packed.alias("s")).schema["s"].dataType.simpleString()
    a = left.select(*keys, F.col(left_ts).alias("_ts"), F.lit(1).alias("_side"), F.struct(*[F.col(c) for c in left.columns]).alias("_l"), F.lit(None).cast(kind).alias("_r"))
    b = right.select(*keys, F.col(right_ts).alias("_ts"), F.lit(0).alias("_side"), F.lit(None).cast(a.schema["_l"].dataType.simpleString()).alias("_l"), packed.alias("_r"))
    w = Window.partitionBy(*keys).orderBy("_ts", "_side").rowsBetween(Window.unboundedPreceding, 0)
    out = a.unionByName(b).withColumn("_r", F.last("_r", ignorenulls=True).over(w)).where("_side = 1")
    return out.select("_l.*", *[F.col("_r")[c].alias(c) for c in columns])


def interval_join(points: DataFrame, spans: DataFrame, keys, at: str, start: str, end: str, width: float) -> DataFrame:
    """Points inside [start, end] of spans with the same keys: equi-join on time buckets of the given width."""
    keys = list(keys)
    p = points.withColumn("_b", F.floor(F.col(at) / width))
    s = spans.withColumn("_b", F.explode(F.sequence(F.floor(F.col(start) / width), F.floor(F.col(end) / width))))
    return p.join(s, [*keys, "_b"]).where(F.col(at).between(F.col(start), F.col(end))).drop("_b")


def multiset_intersect(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.intersectAll(b)


def dropped(fixes: DataFrame, kept: DataFrame) -> DataFrame:
    return fixes.join(kept.select("traj_id", "seq"), ["traj_id", "seq"], "left_anti")


def lowest_k(df: DataFrame, by: str, k: int, keys=("traj_id",)) -> DataFrame:
    """The k rows of least `by` of each trip, ties by seq."""
    w = Window.partitionBy(*keys).orderBy(F.col(by), "seq")
    return df.where(F.col(by).isNotNull()).withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k)


def error_cube(scores: DataFrame, *dims: str) -> DataFrame:
    return scores.cube(*dims).agg(F.count(F.lit(1)).alias("trips"), F.round(F.avg("error_rate"), 6).alias("error_rate"))


def with_region(scores: DataFrame, customer: DataFrame, nation: DataFrame, region: DataFrame) -> DataFrame:
    places = F.broadcast(nation.join(region, nation.n_regionkey == region.r_regionkey).select("n_nationkey", "n_name", "r_name"))
    owners = customer.select(F.col("c_custkey").alias("traj_id"), F.col("c_nationkey").alias("n_nationkey"))
    return scores.join(owners, "traj_id").join(places, "n_nationkey")


def multiset_except(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.exceptAll(b)


def error_sets(scores: DataFrame, a: str, b: str) -> DataFrame:
    """Mean error by (a, b), by a alone and over all: GROUPING SETS; `level` tells them apart."""
    return scores.groupingSets([(a, b), (a,), ()], a, b).agg(F.grouping_id().cast("int").alias("level"), F.count(F.lit(1)).alias("trips"), F.round(F.avg("error_rate"), 6).alias("error_rate"))


def error_percentiles(scores: DataFrame, *by: str) -> DataFrame:
    """Exact quartiles and extremes of the error rate."""
    q = [F.round(F.percentile("error_rate", F.lit(p)), 6).alias(f"p{int(100 * p)}") for p in (0.25, 0.5, 0.75)]
    return scores.groupBy(*by).agg(F.round(F.min("error_rate"), 6).alias("least"), *q, F.round(F.max("error_rate"), 6).alias("most"))


def approximate_profile(scores: DataFrame, edges_of: DataFrame) -> DataFrame:
    """Sketch-based twin for very large tables: approximate distinct edges and median error."""
    one = edges_of.agg(F.approx_count_distinct("edge_id").alias("edges"))
    return one.crossJoin(scores.agg(F.percentile_approx("error_rate", 0.5).alias("median_error")))  # one row each


def trip_json(path: DataFrame) -> DataFrame:
    """(traj_id, json): each path as one JSON object."""
    edges = F.transform(F.array_sort(F.collect_list(F.struct("pos", "edge_id"))), lambda x: x["edge_id"])
    return path.groupBy("traj_id").agg(edges.alias("edges")).select("traj_id", F.to_json(F.struct("traj_id", "edges")).alias("json"))


@pandas_udf(DoubleType())
def path_len(length: pd.Series) -> float:
    """Summed length, as a grouped-aggregate function."""
    return float(length.sum())
