"""Deterministic road lattice, drives and traces derived from the given tables (FIXTURES.md), as lazy plans."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tracekit.functions.geometry import distance_m

WIDTH, PITCH_MM, CELL_M = 144, 100_000, 250


def read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def vertices(spark: SparkSession, sf_dir: str, width: int = WIDTH) -> DataFrame:
    part = read(spark, sf_dir, "part").select(F.col("p_partkey").alias("k"), F.col("p_size").cast("long").alias("size"))
    grid = spark.range(width * width).select(F.col("id").alias("v"), F.expr(f"id div {width}").alias("i"), (F.col("id") % width).alias("j")).crossJoin(F.broadcast(part.agg(F.count(F.lit(1)).alias("n"))))
    spot = F.broadcast(grid).join(part, F.col("v") % F.col("n") == F.col("k"))  # the grid does not grow, part does
    return spot.select("v", (F.col("j") * PITCH_MM + (7 * F.col("size") % 50 - 25) * 1000).alias("x_mm"), (F.col("i") * PITCH_MM + (F.col("size") - 25) * 1000).alias("y_mm"))


def edges(spark: SparkSession, sf_dir: str, width: int = WIDTH) -> DataFrame:
    """Directed lattice edges; cell is the grid cell of the first end."""
    v = vertices(spark, sf_dir, width)
    a = v.select(F.col("v").alias("v_from"), F.col("x_mm").alias("ax"), F.col("y_mm").alias("ay"), F.expr(f"v div {width}").alias("i"), (F.col("v") % width).alias("j"))
    way = F.explode(F.array(*[F.struct(F.lit(d).alias("d"), F.lit(di).alias("di"), F.lit(dj).alias("dj")) for d, (di, dj) in enumerate(((0, 1), (1, 0), (0, -1), (-1, 0)))]))
    a = a.withColumn("w", way).withColumn("ti", F.col("i") + F.col("w.di")).withColumn("tj", F.col("j") + F.col("w.dj")).where(f"ti between 0 and {width - 1} and tj between 0 and {width - 1}")
    a = a.withColumn("v_to", F.col("ti") * width + F.col("tj"))
    b = v.select(F.col("v").alias("v_to"), F.col("x_mm").alias("bx"), F.col("y_mm").alias("by"))
    point = lambda x, y: F.struct(F.col(x).alias("x_mm"), F.col(y).alias("y_mm"))
    return a.join(b, "v_to").select(
        (4 * F.col("v_from") + F.col("w.d")).alias("edge_id"), "v_from", "v_to", distance_m("ax", "ay", "bx", "by").alias("len_m"),
        (F.floor(F.col("ax") / (CELL_M * 1000)) * 1_000_000 + F.floor(F.col("ay") / (CELL_M * 1000))).alias("cell"), F.array(point("ax", "ay"), point("bx", "by")).alias("shape"),
    )


def legs(spark: SparkSession, sf_dir: str, width: int = WIDTH, dealt: bool = False) -> DataFrame:
    """Every event is a leg of its user's staircase drive; 'error' events are stops.  dealt: see :func:`by_trip`."""
    e = read(spark, sf_dir, "events").select(F.col("user_id").alias("traj_id"), "event_id", "ts", (F.col("event_type") == "error").alias("is_stop"), F.get_json_object("props", "$.k").cast("int").alias("k"))
    e = by_trip(e) if dealt else e
    from pyspark.sql import Window

    w = Window.partitionBy("traj_id").orderBy("ts", "event_id")
    e = e.withColumn("legno", (F.row_number().over(w) - 1).cast("long"))
    e = e.withColumn("right", F.expr("((traj_id * 40503 + (legno div 3) * 7919 * (traj_id % 61 + 3)) div 8) % 2 = 0"))
    before = w.rowsBetween(Window.unboundedPreceding, -1)
    moved = lambda cond: F.coalesce(F.sum(F.when(~F.col("is_stop") & cond, 1).otherwise(0)).over(before), F.lit(0))
    e = e.withColumn("j", 7 * F.col("traj_id") % 32 + moved(F.col("right"))).withColumn("i", 13 * F.col("traj_id") % 32 + moved(~F.col("right")))
    e = e.withColumn("v_from", F.col("i") * width + F.col("j")).withColumn("v_to", F.col("v_from") + F.when(F.col("is_stop"), 0).when(F.col("right"), 1).otherwise(width))
    return e.select("traj_id", "legno", "event_id", "ts", "k", "is_stop", F.col("v_from").cast("long").alias("v_from"), F.col("v_to").cast("long").alias("v_to"))


def _edge():
    """The edge that a moving leg drives."""
    return 4 * F.col("v_from") + F.when(F.col("v_to") == F.col("v_from") + 1, 0).otherwise(1)


def truth(spark: SparkSession, sf_dir: str, width: int = WIDTH) -> DataFrame:
    from pyspark.sql import Window

    moves = legs(spark, sf_dir, width).where("not is_stop")
    pos = F.row_number().over(Window.partitionBy("traj_id").orderBy("legno")) - 1
    return moves.select("traj_id", pos.cast("int").alias("pos"), _edge().alias("edge_id"))


def fixes(spark: SparkSession, sf_dir: str, fpl: int = 10, width: int = WIDTH, gaps: bool = False) -> DataFrame:
    """One fix a second, fpl on each leg.  gaps: legs whose event has k < 5 leave a hole (fleet A)."""
    way = legs(spark, sf_dir, width)
    if gaps:
        way = way.where("k is null or k >= 5")
    v = vertices(spark, sf_dir, width)
    ends = [v.select(F.col("v").alias(f"v_{n}"), F.col("x_mm").alias(f"{c}x"), F.col("y_mm").alias(f"{c}y")) for n, c in (("from", "a"), ("to", "b"))]
    rows = way.join(ends[0], "v_from").join(ends[1], "v_to").withColumn("s", F.explode(F.sequence(F.lit(0), F.lit(fpl - 1))))
    seq = F.col("legno") * fpl + F.col("s")
    at = lambda c: F.expr(f"(a{c} * ({fpl} - s) + b{c} * s) div {fpl}")
    rows = rows.select("traj_id", seq.alias("seq"), F.timestamp_seconds(F.lit(1_704_067_200) + seq).alias("ts"), seq.cast("double").alias("t_s"), at("x").alias("x_mm"), at("y").alias("y_mm"), "legno", "is_stop")
    return rows


def drives(spark: SparkSession, sf_dir: str, gaps: bool = False, parity: int | None = None, true: bool = False) -> DataFrame:
    """(traj_id, legs): the legs of :func:`fixes` with the ends' coordinates, one row a trip, so that kernels of the JVM
    make the fixes themselves and no fix is exchanged.  true: legs without fixes too, with null coordinates, and edge, the
    edge of :func:`truth` or null, so that the truth needs no exchange of its own.
    """
    way, v = legs(spark, sf_dir, dealt=True), vertices(spark, sf_dir)
    way = way if parity is None else way.where(F.col("traj_id") % 2 == parity)
    seen = F.col("k").isNull() | (F.col("k") >= 5) if gaps else F.lit(True)
    way = way if true else way.where(seen)
    for n, c in (("from", "a"), ("to", "b")):
        way = way.join(F.broadcast(v.select(F.col("v").alias(f"v_{n}"), F.col("x_mm").alias(f"{c}x"), F.col("y_mm").alias(f"{c}y"))), f"v_{n}", "left" if true else "inner")
    ends = [F.when(seen, F.col(c)).alias(c) for c in ("ax", "ay", "bx", "by")] if true else ["ax", "ay", "bx", "by"]
    edge = [F.when(~F.col("is_stop"), _edge()).alias("edge")] if true else []
    return way.groupBy("traj_id").agg(F.collect_list(F.struct("legno", *ends, *edge)).alias("legs"))


def by_trip(df: DataFrame) -> DataFrame:
    """Dealt by trip into the session's number of shuffle partitions.  Windows and kernels by trip, and joins with a
    broadcast network, all keep this one exchange; an explicit number is not merged by size, since kernels cost far
    more per byte than scans.
    """
    return df.repartition(int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")), "traj_id")


def add_noise(df: DataFrame, sigma_m: float, seed: str = "42") -> DataFrame:
    """Polar noise: uniform angle, zero-mean normal radius.  Drawn from a hash of (seed, traj_id, seq), so any
    partitioning and any engine give the same offsets.  The exchange that follows also keeps these costly expressions
    out of later joins' conditions.
    """
    if not sigma_m:
        return by_trip(df)
    digest = F.md5(F.concat_ws(":", F.lit(seed), F.col("traj_id"), F.col("seq")))
    u = [(F.conv(F.substring(digest, 8 * i + 1, 8), 16, 10).cast("long") + 0.5) / 4294967296.0 for i in range(3)]
    radius = sigma_m * F.sqrt(-2.0 * F.log(u[0])) * F.cos(2 * F.pi() * u[1])
    theta = 2 * F.pi() * u[2]
    df = df.withColumn("_r", radius).withColumn("_t", theta)
    df = df.withColumns({"x_mm": (F.col("x_mm") + F.round(1000.0 * F.col("_r") * F.cos("_t"))).cast("long"), "y_mm": (F.col("y_mm") + F.round(1000.0 * F.col("_r") * F.sin("_t"))).cast("long")}).drop("_r", "_t")
    return by_trip(df)


def noisy(spark: SparkSession, sf_dir: str, sigma_m: float = 20, fpl: int = 10, gaps: bool = False) -> DataFrame:
    return add_noise(fixes(spark, sf_dir, fpl, gaps=gaps), sigma_m)


def supplier_curves(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Volume fixture: each supplier's line items as a plane curve ordered by ship date."""
    from pyspark.sql import Window

    rows = read(spark, sf_dir, "lineitem")
    order = ["l_shipdate", "l_orderkey", "l_linenumber", "l_partkey", "l_extendedprice", "l_quantity", "l_discount", "l_tax", "l_returnflag", "l_linestatus"]
    seq = F.row_number().over(Window.partitionBy("l_suppkey").orderBy(*order)) - 1
    return rows.select(F.col("l_suppkey").alias("traj_id"), seq.cast("long").alias("seq"), F.col("l_shipdate").alias("ts"), F.unix_timestamp("l_shipdate").cast("double").alias("t_s"), (1000 * F.col("l_partkey")).alias("x_mm"), F.round(100 * F.col("l_extendedprice")).cast("long").alias("y_mm"))


def irregular(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One fix per event, at its own time."""
    way, v = legs(spark, sf_dir), vertices(spark, sf_dir)
    return way.join(v, way.v_from == v.v).select("traj_id", F.col("legno").alias("seq"), "ts", (F.expr("timestampdiff(MICROSECOND, timestamp_ntz'1970-01-01', ts)") / 1e6).alias("t_s"), "x_mm", "y_mm", "event_id")
