"""Windowed measures over a stream (or a table) of timed rows; every function works on both."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tracekit.schema import EVENT
from tracekit.sources.io import shared_folder


def event_stream(spark, sf_dir: str, files_per_trigger: int | None = None) -> DataFrame:
    reader = spark.readStream.schema(EVENT)
    if files_per_trigger:
        reader = reader.option("maxFilesPerTrigger", files_per_trigger)
    return reader.parquet(f"{sf_dir}/events*.parquet")


def tumbling_counts(df: DataFrame, width: str = "1 day", late: str = "2 days") -> DataFrame:
    w = F.window("ts", width)
    return df.withWatermark("ts", late).groupBy(w.alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start_ts"), "event_type", "n")


def sliding_value(df: DataFrame, width: str = "2 days", step: str = "1 day", late: str = "3 days") -> DataFrame:
    cents = F.sum(F.round(F.col("value") * 100).cast("long"))
    return df.withWatermark("ts", late).groupBy(F.window("ts", width, step).alias("w")).agg(F.count(F.lit(1)).alias("n"), cents.alias("value_cents")).select(F.col("w.start").alias("start_ts"), "n", "value_cents")


def session_trips(df: DataFrame, gap: str = "12 hours", late: str = "2 days") -> DataFrame:
    w = F.session_window("ts", gap)
    return df.withWatermark("ts", late).groupBy(w.alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n_fixes")).select("user_id", F.col("w.start").alias("start_ts"), F.col("w.end").alias("end_ts"), "n_fixes")


def first_seen(df: DataFrame, keys=("event_id",), late: str = "1 hour") -> DataFrame:
    return df.withWatermark("ts", late).dropDuplicatesWithinWatermark(list(keys))


def with_network(fixes: DataFrame, static: DataFrame, on: str) -> DataFrame:
    """Stream-static join."""
    return fixes.join(static, on)


def run_to_files(df: DataFrame, mode: str = "complete") -> DataFrame:
    """Drains a finite stream into Parquet in the shared folder and reads it back.

    append: every micro-batch adds its rows.  update: as append; rows of later batches are later versions.  complete:
    each micro-batch writes the whole result anew; the last one counts.  Nothing passes through the driver.
    """
    spark = df.sparkSession
    folder = f"{shared_folder(spark)}/stream-{uuid.uuid4().hex}"

    def write(batch: DataFrame, n: int) -> None:
        batch.write.mode("overwrite").parquet(f"{folder}/out/micro_batch={n}")

    query = df.writeStream.outputMode(mode).foreachBatch(write).option("checkpointLocation", f"{folder}/state").trigger(availableNow=True).start()
    query.awaitTermination()
    out = spark.read.parquet(f"{folder}/out")
    if mode == "complete":
        out = out.where(F.col("micro_batch") == out.agg(F.max("micro_batch")).first()[0])
    return out.drop("micro_batch")
