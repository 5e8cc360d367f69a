"""Readers and writers of fix tables."""

from __future__ import annotations

import re
import tempfile

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tracekit.functions.geometry import to_local_xy
from tracekit.schema import FIX


def shared_folder(spark: SparkSession) -> str:
    """spark.checkpoint.dir of the session, or the checkpoint folder in use; a temporary one for local masters only, as
    other machines would not see it.
    """
    context = spark.sparkContext
    named = spark.conf.get("spark.checkpoint.dir", None) or context.getConf().get("spark.checkpoint.dir") or context.getCheckpointDir()
    if not named:
        if not re.match(r"local($|\[)", context.master or ""):
            raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
        named = "file://" + tempfile.mkdtemp(prefix="shared-")
    return named


def checkpointed(df: DataFrame) -> DataFrame:
    """Reliable checkpoint, in the shared folder where the session has set no checkpoint folder itself."""
    context = df.sparkSession.sparkContext
    if context.getCheckpointDir() is None:
        context.setCheckpointDir(shared_folder(df.sparkSession))
    return df.checkpoint()


def read_fixes(spark: SparkSession, path: str, fmt: str = "parquet", schema=FIX) -> DataFrame:
    """parquet, orc, json or csv with an explicit schema."""
    reader = spark.read.schema(schema)
    return (reader.option("header", True) if fmt == "csv" else reader).format(fmt).load(path)


def stream_fixes(spark: SparkSession, path: str, fmt: str = "parquet", schema=FIX, files_per_trigger: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).format(fmt).load(path)


def rate_fixes(spark: SparkSession, rows_per_second: int = 1000, trips: int = 50) -> DataFrame:
    """Synthetic load for stream tests."""
    r = spark.readStream.format("rate").option("rowsPerSecond", rows_per_second).load()
    return r.select((F.col("value") % trips).alias("traj_id"), F.expr(f"value div {trips}").alias("seq"), F.col("timestamp").alias("ts"), (F.col("value") * 1000).alias("x_mm"), (F.col("value") % 7 * 1000).alias("y_mm"))


def from_lat_lon(df: DataFrame, lat0: float, lon0: float, lat: str = "lat", lon: str = "lon") -> DataFrame:
    x, y = to_local_xy(lat, lon, lat0, lon0)
    return df.withColumns({"x_mm": x, "y_mm": y})


def write_by_day(df: DataFrame, path: str, fmt: str = "parquet") -> None:
    """Partitioned by day; the rebalance hint lets Spark size the files."""
    df.withColumn("day", F.to_date("ts")).hint("rebalance", F.col("day")).write.mode("overwrite").partitionBy("day").format(fmt).save(path)


def write_bucketed(df: DataFrame, name: str, buckets: int) -> None:
    """Bucketed and sorted by trip, so later windows and kernels need no exchange."""
    df.write.mode("overwrite").bucketBy(buckets, "traj_id").sortBy("traj_id", "seq").saveAsTable(name)
