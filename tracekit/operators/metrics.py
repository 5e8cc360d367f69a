"""Accuracy by edge length, and small helpers to compare methods."""

from __future__ import annotations

import statistics
import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def score(true: DataFrame, pred: DataFrame, edges: DataFrame, as_set: bool = False) -> DataFrame:
    """Per trip: lengths, precision, recall, f1, error_rate, d_minus, d_plus, hmm_error.

    The intersection is that of edge multisets (or sets).  Both sides are aggregated to (traj_id, edge_id) counts
    before they meet; a trip without prediction scores error 1.  Sums are over whole millimetres, so they do not depend
    on the order of addition.
    """
    counts = []
    for df, name in ((true, "n_true"), (pred, "n_pred")):
        n = F.lit(1) if as_set else F.count(F.lit(1))
        counts.append(df.groupBy("traj_id", "edge_id").agg((F.max(F.lit(1)) if as_set else n).alias(name)))
    both = counts[0].join(counts[1], ["traj_id", "edge_id"], "full").fillna(0, ["n_true", "n_pred"])
    both = both.join(edges.select("edge_id", F.round(F.col("len_m") * 1000).cast("long").alias("mm")), "edge_id")
    return rates(both.groupBy("traj_id").agg(*[(F.sum(n * F.col("mm")) / 1000.0).alias(c) for n, c in ((F.col("n_true"), "len_true"), (F.col("n_pred"), "len_pred"), (F.least("n_true", "n_pred"), "len_hit"))]))


def rates(sums: DataFrame) -> DataFrame:
    """Adds the measures to len_true, len_pred and len_hit."""
    zero = F.lit(0.0)
    out = sums.withColumn("precision", F.when(F.col("len_pred") > 0, F.col("len_hit") / F.col("len_pred")).otherwise(zero)).withColumn("recall", F.when(F.col("len_true") > 0, F.col("len_hit") / F.col("len_true")).otherwise(zero))
    out = out.withColumn("f1", F.when(F.col("precision") + F.col("recall") > 0, 2 * F.col("precision") * F.col("recall") / (F.col("precision") + F.col("recall"))).otherwise(zero))
    out = out.withColumn("error_rate", 1 - F.col("f1")).withColumn("d_minus", F.col("len_true") - F.col("len_hit")).withColumn("d_plus", F.col("len_pred") - F.col("len_hit"))
    return out.withColumn("hmm_error", F.when(F.col("len_true") > 0, (F.col("d_minus") + F.col("d_plus")) / F.col("len_true")))


def rounded(df: DataFrame, places: int = 6) -> DataFrame:
    return df.select([F.round(c, places).alias(c) if t == "double" else F.col(c) for c, t in df.dtypes])


def summary(scores: DataFrame, *by: str, **more) -> DataFrame:
    """Macro means over trips, and micro rates from summed lengths.  Rows with null measures are no trips; more: further
    aggregates of all rows.
    """
    grouped = scores.groupBy(*by) if by else scores.groupBy()
    out = grouped.agg(F.count("error_rate").alias("trips"), *(v.alias(k) for k, v in more.items()), F.avg("error_rate").alias("error_rate"), F.avg("hmm_error").alias("hmm_error"), *(F.sum(c).alias(f"_{c}") for c in ("len_true", "len_pred", "len_hit")))
    micro = F.when(F.col("_len_true") + F.col("_len_pred") > 0, 1 - 2 * F.col("_len_hit") / (F.col("_len_true") + F.col("_len_pred")))
    return out.withColumn("micro_error_rate", micro).drop("_len_true", "_len_pred", "_len_hit")


def improvement(before: DataFrame, after: DataFrame) -> DataFrame:
    """Per trip, how much closer to the truth the second score is."""
    b = before.select("traj_id", F.col("error_rate").alias("error_before"))
    return b.join(after.select("traj_id", F.col("error_rate").alias("error_after")), "traj_id").withColumn("gain", F.col("error_before") - F.col("error_after")).withColumn("improved", F.col("gain") > 0)


def compression(raw: DataFrame, kept: DataFrame) -> DataFrame:
    n = raw.groupBy("traj_id").agg(F.count(F.lit(1)).alias("n_in"))
    m = kept.groupBy("traj_id").agg(F.count(F.lit(1)).alias("n_kept"))
    return n.join(m, "traj_id", "left").fillna(0, ["n_kept"]).withColumn("kept_share", F.col("n_kept") / F.col("n_in"))


def stop_survival(fixes: DataFrame, kept: DataFrame) -> DataFrame:
    """Share of stop fixes and of moving fixes that are kept."""
    flag = fixes.select("traj_id", "seq", "is_stop").join(kept.select("traj_id", "seq", F.lit(1).alias("_kept")), ["traj_id", "seq"], "left")
    return flag.groupBy("is_stop").agg(F.count(F.lit(1)).alias("n_in"), F.count("_kept").alias("n_kept"), F.round(F.count("_kept") / F.count(F.lit(1)), 6).alias("kept_share"))


def timed(df: DataFrame, repeats: int = 3, warm_up: int = 1) -> float:
    """Median seconds of writing a frame to the noop sink."""
    took = []
    for i in range(warm_up + repeats):
        began = time.perf_counter()
        df.write.format("noop").mode("overwrite").save()
        if i >= warm_up:
            took.append(time.perf_counter() - began)
    return statistics.median(took)
