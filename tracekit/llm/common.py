"""Shared Spark helpers: table reading, lineage cuts, document blocks and connected components."""

from __future__ import annotations

import gc
import re
import tempfile

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Compressed bytes that one document block aims at, and the bytes of input that one index shard covers.
BLOCK_BYTES, SHARD_BYTES = 8 << 20, 32 << 20
MIN_BLOCKS = 128
UNKNOWN_SIZE = 1 << 58


def read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def cut(df: DataFrame) -> DataFrame:
    """Reliable checkpoint, in the shared folder."""
    spark = df.sparkSession
    context = spark.sparkContext
    if context.getCheckpointDir() is None:
        context.setCheckpointDir(shared_folder(spark))
    return df.checkpoint(eager=True)


def input_bytes(df: DataFrame, text: str = "text") -> int:
    """Optimizer's size of a file-backed frame; the summed text length where it has none."""
    size = int(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes())
    if size >= UNKNOWN_SIZE:
        size = df.agg(F.sum(F.octet_length(text))).first()[0] or 0
    return size


def block_count(df: DataFrame, text: str = "text", block_bytes: int = BLOCK_BYTES) -> int:
    return max(MIN_BLOCKS, -(-input_bytes(df, text) // block_bytes))


def shard_count(df: DataFrame, text: str = "text", shard_bytes: int = SHARD_BYTES) -> int:
    """Shards of an index over all blocks: by the input's size, not by the number of blocks."""
    return max(MIN_BLOCKS, -(-input_bytes(df, text) // shard_bytes))


def block_of(id_col: str, n: int, text: str | None = None):
    """The block of a document: by its id, by its text where the id is null."""
    key = F.xxhash64(F.col(id_col).cast("long"))
    if text:
        key = F.when(F.col(id_col).isNull(), F.xxhash64(text)).otherwise(key)
    return F.pmod(key, F.lit(n)).cast("int")


def blocks(docs: DataFrame, n: int, id_col: str = "doc_id", text: str = "text", extra: list | None = None) -> DataFrame:
    """(pid, doc_id, text, extra columns): documents dealt into n blocks by id (by text where the id is null).

    Used several times in one plan, the exchange on pid is computed once and reused.
    """
    return docs.select(block_of(id_col, n, text).alias("pid"), F.col(id_col).cast("long").alias("doc_id"), F.col(text).cast("string").alias("text"), *(extra or []))


def smallest(df: DataFrame, k: int, *keys: str, salt: int = 0) -> DataFrame:
    """The k rows of least 64-bit hash of the keys: a bounded sample that no order or partitioning changes.

    Rows are counted first, and only those below a hash that about 2k + 1000 rows stay under are sorted; were they fewer
    than k after all, all rows would be.
    """
    n = df.count()
    ranked = df.withColumn("_h", F.xxhash64(*keys, F.lit(salt)))
    share = (2 * k + 1000) / max(n, 1)
    if share < 1:
        near = ranked.where(F.col("_h") < int(share * 2.0**64) - 2**63)
        ranked = near if near.count() >= k else ranked
    return ranked.orderBy("_h", *keys).limit(k).drop("_h")


def components(edges: DataFrame, a: str = "a", b: str = "b", max_rounds: int = 200) -> DataFrame:
    """(node, component): smallest node reachable, by alternating large-star and small-star rounds.

    Rounds grow with the logarithm of a component's size; more than max_rounds are an error.  Each star step is one
    aggregation with map-side combine and one equi-join, so a hub's neighbours never meet in one task's memory.
    """
    pairs = edges.select(F.col(a).cast("long").alias("u"), F.col(b).cast("long").alias("v")).where("u is not null and v is not null and u <> v")
    pairs = cut(pairs.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct())
    seen = None
    for _ in range(max_rounds):
        both = pairs.union(pairs.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(low, "u").select(F.when(F.col("v") == F.col("m"), F.col("u")).otherwise(F.col("v")).alias("u"), F.col("m").alias("v"))
        pairs = cut(small.where("u <> v").distinct())
        state = tuple(pairs.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first())
        if state == seen or state[0] == 0:
            break
        seen = state
    else:
        raise RuntimeError(f"components are not closed after {max_rounds} rounds")
    tidy(pairs.sparkSession)
    roots = pairs.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct()
    return pairs.select(F.col("u").alias("node"), F.col("v").alias("component")).union(roots)


def tidy(spark: SparkSession) -> None:
    """Lets the driver notice which shuffle files and checkpoints nothing refers to any more, so that Spark deletes them
    now and not at some later collection; rounds of many small exchanges would pile them up.
    """
    gc.collect()
    spark.sparkContext._jvm.System.gc()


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
