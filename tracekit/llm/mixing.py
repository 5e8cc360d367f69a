"""Mixing sources to target weights by weighted fair queueing.

Each source's documents, in a fixed shuffled order and repeated up to three passes, get a virtual finish time: the
source's cumulative words divided by its target.  The mix is the prefix of all documents by finish time that fits the
total budget.

The order is a hash of the id, cut into about sqrt(rows) key ranges.  Running sums are two-level (range totals first,
then within a range), so a source with a third of all rows is spread over all its ranges.  Only ids, sizes and keys
are exchanged, never texts.
"""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from tracekit.llm import common

WORD = r"[^\x20\x09-\x0D]+"
WEIGHTS = (5, 2, 1)
MAX_PASSES = 3
#: Sources up to which their table is sent whole to every task; beyond, it is joined by an exchange.
BROADCAST_SOURCES = 100_000
_KEY_BITS = 60
_BINS = 1024


def fair_targets(sizes: list[int], weights: list[int], budget: int, passes: int = MAX_PASSES) -> list[float]:
    """Share of the budget by weight; a share stops at `passes` times the size, its excess going to the others.  Plain
    twin of :func:`source_table`.
    """
    order = sorted(range(len(sizes)), key=lambda i: (sizes[i] * passes / weights[i], i))
    left, weight, full = budget, sum(weights), set()
    for i in order:
        if passes * sizes[i] * weight > weights[i] * left:
            break
        full.add(i)
        left -= passes * sizes[i]
        weight -= weights[i]
    return [float(passes * s) if i in full else weights[i] * left / weight for i, s in enumerate(sizes)]


def _running(df: DataFrame, order: list, **sums) -> DataFrame:
    """df with, for each name, the sum of a column over all rows before in the given order.

    Rows are dealt into ranges of the order; each range's totals are summed first, then the rows within it, so no task
    holds more than a range (and one row a range).
    """
    ranged = common.cut(df.repartitionByRange(*order).withColumn("_range", F.spark_partition_id()))
    totals = ranged.groupBy("_range").agg(*(F.sum(c).alias(f"_{n}") for n, c in sums.items()))
    before = Window.partitionBy(F.lit(0)).orderBy("_range").rowsBetween(Window.unboundedPreceding, -1)  # one row a range
    totals = totals.select("_range", *(F.coalesce(F.sum(f"_{n}").over(before), F.lit(0)).alias(f"_{n}") for n in sums))
    own = Window.partitionBy("_range").orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)
    rows = ranged.join(F.broadcast(totals), "_range")
    return rows.select(*df.columns, *((F.col(f"_{n}") + F.coalesce(F.sum(c).over(own), F.lit(0))).cast("long").alias(n) for n, c in sums.items()))


def source_table(totals: DataFrame, weights=WEIGHTS, passes: int = MAX_PASSES) -> DataFrame:
    """(sid, name, source_size, target) of (name, source_size): sources in order of code points, null last, weigh
    `weights` in turn; targets as :func:`fair_targets` gives them.  Sources stay in Spark, however many there are.
    """
    ranked = _running(totals.withColumn("one", F.lit(1).cast("long")), [F.col("name").isNull(), F.col("name")], sid="one")
    pick = F.element_at(F.array(*[F.lit(w).cast("long") for w in weights]), (F.col("sid") % len(weights) + 1).cast("int"))
    ranked = ranked.withColumn("weight", pick).withColumn("most", passes * F.col("source_size")).withColumn("room", F.col("most") / F.col("weight"))
    filled = common.cut(_running(ranked.drop("one"), [F.col("room"), F.col("sid")], spent="most", gone="weight"))
    budget, weight = filled.agg(F.coalesce(F.sum("source_size"), F.lit(0)), F.coalesce(F.sum("weight"), F.lit(0))).first()
    fits = F.col("most") * (weight - F.col("gone")) <= F.col("weight") * (budget - F.col("spent"))
    first = filled.where(~fits).agg(F.min(F.struct("room", "sid"))).first()[0]
    full = F.lit(True) if first is None else F.struct("room", "sid") < F.struct(F.lit(first.room), F.lit(first.sid).cast("long"))
    done = filled.where(full).agg(F.coalesce(F.sum("most"), F.lit(0)), F.coalesce(F.sum("weight"), F.lit(0))).first()
    left, others = budget - done[0], max(weight - done[1], 1)
    target = F.when(full, F.col("most").cast("double")).otherwise((F.col("weight") * F.lit(left).cast("long")).cast("double") / F.lit(float(others)))
    return filled.select(F.col("sid").cast("int").alias("sid"), "name", "source_size", target.alias("target"))


def mix(docs: DataFrame, weights=WEIGHTS, passes: int = MAX_PASSES, id_col: str = "doc_id", source: str = "source", text: str = "text") -> DataFrame:
    """(doc_id, size, source_size, target, taken) for every input row.

    size: words of the text (null or empty: 0, never taken).  Sources by code point, null last, weigh `weights` in turn
    and share as many words as there are.  taken: a whole multiple of size, at most `passes` times; a source's taken
    words miss its target by one document at most.  A row with a null id stands in the order by its text's hash, like any
    other; rows equal in id, source, size and text are interchangeable.  Deterministic: reruns and other partitionings
    agree.  Other columns are not read.  Empty table: empty result.
    """
    return _mix(docs, weights, passes, id_col, source, text).select("doc_id", "size", "source_size", "target", "taken")


def _mix(docs: DataFrame, weights, passes: int, id_col: str, source: str, text: str) -> DataFrame:
    """As mix, with source and the text's hash."""
    words = F.xxhash64(F.col(text).cast("string"))
    digest = F.md5(F.coalesce(F.col(id_col).cast("string"), F.concat(F.lit("null"), words.cast("string"))))
    rows = common.cut(docs.select(
        F.col(id_col).cast("long").alias("doc_id"), F.col(source).cast("string").alias("source"),
        F.coalesce(F.regexp_count(F.col(text), F.lit(WORD)), F.lit(0)).cast("long").alias("size"),
        F.conv(F.substring(digest, 1, _KEY_BITS // 4), 16, 10).cast("long").alias("key"), words.alias("words"),
    ))
    totals = common.cut(rows.groupBy("source").agg(F.sum("size").alias("source_size"), F.count(F.lit(1)).alias("n")))
    count, budget, sources = totals.agg(F.coalesce(F.sum("n"), F.lit(0)), F.coalesce(F.sum("source_size"), F.lit(0)), F.count(F.lit(1))).first()
    table = source_table(totals.select(F.col("source").alias("name"), "source_size"), weights, passes)
    if sources <= BROADCAST_SOURCES:
        table = F.broadcast(table)
    step = -(-(1 << _KEY_BITS) // max(1, math.isqrt(count)))
    rows = rows.join(table, F.col("source").eqNullSafe(F.col("name"))).select("doc_id", "source", "sid", "size", "key", "words", "source_size", "target", F.expr(f"key div {step}").alias("range"))
    ranges = rows.groupBy("sid", "range").agg(F.sum("size").alias("total"))
    before = Window.partitionBy("sid").orderBy("range").rowsBetween(Window.unboundedPreceding, -1)
    ranges = ranges.select("sid", "range", F.coalesce(F.sum("total").over(before), F.lit(0)).alias("offset"))
    order = Window.partitionBy("sid", "range").orderBy("key", "doc_id", "size", "words").rowsBetween(Window.unboundedPreceding, 0)
    queued = rows.join(ranges, ["sid", "range"]).withColumn("cum", F.col("offset") + F.sum("size").over(order))
    queued = queued.withColumn("whole", sum((F.when((p * F.col("source_size") + F.col("cum")) / F.col("target") <= 1.0, 1).otherwise(0) for p in range(passes)), F.lit(0)))
    queued = common.cut(queued.withColumn("whole", F.when(F.col("size") > 0, F.col("whole")).otherwise(0)))
    spent = queued.agg(F.coalesce(F.sum(F.col("whole") * F.col("size")), F.lit(0))).first()[0]
    rest = budget - spent
    # finish times above 1: the budget left by each source's last whole document
    late = queued.where("size > 0").withColumn("pass", F.explode(F.sequence(F.lit(0), F.lit(passes - 1))))
    late = late.withColumn("finish", (F.col("pass") * F.col("source_size") + F.col("cum")) / F.col("target"))
    late = late.where((F.col("finish") > 1.0) & (F.col("pass") * F.col("source_size") + F.col("cum") - F.col("size") - F.col("target") <= rest))
    top = late.agg(F.max("finish")).first()[0]
    last = None
    if top is not None:
        late = late.withColumn("bin", F.floor((F.col("finish") - 1.0) / (top - 1.0) * _BINS))
        bins = late.groupBy("bin").agg(F.sum("size").alias("total"))
        lead = Window.partitionBy(F.lit(0)).orderBy("bin").rowsBetween(Window.unboundedPreceding, -1)  # at most _BINS + 1 rows
        bins = bins.select("bin", F.coalesce(F.sum("total").over(lead), F.lit(0)).alias("lead"))
        line = Window.partitionBy("bin").orderBy("finish", "sid", "cum").rowsBetween(Window.unboundedPreceding, 0)
        late = late.join(bins, "bin").where(F.col("lead") <= rest).withColumn("total", F.col("lead") + F.sum("size").over(line))
        last = late.where(F.col("total") <= rest).agg(F.max(F.struct("finish", "sid", "cum"))).first()[0]
    times = F.col("whole")
    if last is not None:
        for p in range(passes):
            at = (p * F.col("source_size") + F.col("cum")) / F.col("target")
            times = times + F.when((F.col("size") > 0) & (at > 1.0) & (F.struct(at, F.col("sid"), F.col("cum")) <= F.struct(F.lit(last.finish), F.lit(last.sid).cast("int"), F.lit(last.cum).cast("long"))), 1).otherwise(0)
    return queued.withColumn("taken", times * F.col("size"))


NEW = ("size", "source_size", "target", "taken", "epochs")


def mixed(docs: DataFrame, weights=WEIGHTS, passes: int = MAX_PASSES, id_col: str = "doc_id", source: str = "source", text: str = "text") -> DataFrame:
    """The documents the mix takes, with size, source_size, target, taken and epochs (taken / size); the rest, and all
    rows without words, are left out.

    Row for row as :func:`mix` decides: rows that repeat id, source and text are numbered on both sides, and the first
    ones are those taken most often.  Input columns named as the new ones are replaced.  An empty table gives an empty
    result.
    """
    keys = ["_id", "_words", "_source"]

    def numbered(df, *order):
        """One exchange, by a hash of the keys, serves the numbering and the join."""
        df = df.withColumn("_key", F.xxhash64(*keys)).repartition("_key")
        return df.withColumn("_nth", F.row_number().over(Window.partitionBy("_key", *keys).orderBy(*order)))

    plan = _mix(docs, weights, passes, id_col, source, text).where("size > 0")
    plan = plan.select(F.col("doc_id").alias("_id"), F.col("words").alias("_words"), F.col("source").alias("_source"), "size", "source_size", "target", "taken", F.expr("taken div size").alias("epochs"))
    plan = numbered(plan, F.desc("taken")).where("taken > 0")
    place = {c: f"_{i}" for i, c in enumerate(docs.columns)}  # input columns may have any name
    rows = docs.toDF(*place.values()).select(*(place[c] for c in docs.columns if c not in NEW), F.col(place[id_col]).cast("long").alias("_id"), F.xxhash64(F.col(place[text]).cast("string")).alias("_words"), F.col(place[source]).cast("string").alias("_source"))
    rows = numbered(rows, F.lit(0))
    plan = plan.toDF(*(f"{c}2" if c.startswith("_") else c for c in plan.columns))
    one, two = (F.struct(*(f"{c}{n}" for c in (*keys, "_nth"))) for n in ("", "2"))
    joined = rows.join(plan, (F.col("_key") == F.col("_key2")) & (one <= two) & (one >= two))
    return joined.select(*(F.col(place[c]).alias(c) for c in docs.columns if c not in NEW), *NEW)
