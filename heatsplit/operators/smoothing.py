"""Heat by exponential smoothing of presence, in several equal forms.

heat(r) = a * sum over slices with r of g^(end - slice) + e0 * g^(end - begin + 1), g = 1 - a.  The sum is a partial
aggregate, so a log of any size needs one shuffle of (record, partial sum)."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .clock import extent, presence

DIGITS = 12


def check_alpha(a: float) -> float:
    if not 0 < a < 1:
        raise ValueError(f"the decay factor must lie between 0 and 1, not {a}")
    return 1 - a


def tail(a: float, begin: int, end: int, initial: float = 1.0) -> float:
    """What an assumed estimate ``initial`` just before the log still weighs at its end; the same for all records."""
    return initial * (1 - a) ** (end - begin + 1)


def weight(a: float, end: int | Column) -> Column:
    """Weight of a presence at ``slice``."""
    return F.lit(a) * F.pow(F.lit(1 - a), (F.lit(end) if not isinstance(end, Column) else end) - F.col("slice"))


def heat(log: DataFrame, a: float, end: int | None = None, begin: int | None = None, initial: float = 1.0, record: str = "record_id", distinct: bool = False, partitions: int | None = None) -> DataFrame:
    """record, heat, by the closed form.  ``distinct``: the log's pairs are known to be distinct.  ``partitions``: hash the
    records first, so that counting presence and summing share one exchange."""
    check_alpha(a)
    if end is None or begin is None:
        found = extent(log)
        if found is None:
            return log.select(record, F.lit(0.0).alias("heat")).limit(0)
        begin, end = found if begin is None else (begin, found[1]), found[1] if end is None else end
        begin = begin[0] if isinstance(begin, tuple) else begin
    log = log.repartition(partitions, record) if partitions else log
    log = log if distinct else presence(log, record)
    return log.groupBy(record).agg((F.sum(weight(a, end)) + F.lit(tail(a, begin, end, initial))).alias("heat"))


def heats(log: DataFrame, decays: list[float], initial: float = 1.0, record: str = "record_id") -> DataFrame:
    """record, heat_0, heat_1, ...: heat by several decays from one pass; records are hashed once, for presence and sums."""
    for a in decays:
        check_alpha(a)
    found = extent(log)
    if found is None:
        return log.select(record, *(F.lit(0.0).alias(f"heat_{j}") for j in range(len(decays)))).limit(0)
    begin, end = found
    parts = int(log.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    pairs = presence(log.select(record, "slice").repartition(parts, record), record)
    return pairs.groupBy(record).agg(*((F.sum(weight(a, end)) + F.lit(tail(a, begin, end, initial))).alias(f"heat_{j}") for j, a in enumerate(decays)))


def dense_series(log: DataFrame, a: float, initial: float = 1.0, record: str = "record_id") -> DataFrame:
    """record, series: the estimate after every slice by the step recurrence.  One array entry per slice: for small logs."""
    begin, end = extent(log)
    seen = presence(log, record).groupBy(record).agg(F.collect_set("slice").alias("seen"))
    start = F.struct(F.lit(float(initial)).alias("e"), F.array().cast("array<double>").alias("out"))

    def step(acc, t):
        e = a * F.array_contains("seen", t).cast("int") + (1 - a) * acc["e"]
        return F.struct(e.alias("e"), F.concat(acc["out"], F.array(e)).alias("out"))

    return seen.select(record, F.aggregate(F.sequence(F.lit(begin).cast("long"), F.lit(end).cast("long")), start, step, lambda x: x["out"]).alias("series"))


def dense_fold(log: DataFrame, a: float, initial: float = 1.0, record: str = "record_id", span: int = 16) -> DataFrame:
    """record, heat: the last estimate of ``dense_series`` without its arrays, for logs of any length.  The step recurrence runs
    over every slice of a block of ``span`` slices, from 0; the blocks of a record add what they decay to.  A block without the
    record adds nothing, so the work follows the accesses."""
    found = extent(log)
    if found is None:
        return log.select(record, F.lit(0.0).alias("heat")).limit(0)
    begin, end = found
    inside = presence(log, record).groupBy(record, F.expr(f"(slice - {begin}) div {span}").alias("block")).agg(F.bit_or(F.expr(f"shiftleft(1L, cast((slice - {begin}) % {span} as int))")).alias("seen"))
    e = F.lit(0.0)
    for t in range(span):
        e = a * F.shiftright("seen", t).bitwiseAND(F.lit(1).cast("long")) + (1 - a) * e
    left = F.lit(end - begin).cast("long") - (F.col("block") * span + (span - 1))  # slices after the block; the last block may reach beyond the log
    value = inside.withColumn("e", e).withColumn("left", left)
    return value.groupBy(record).agg((F.sum(F.col("e") * F.pow(F.lit(1 - a), F.col("left"))) + F.lit(tail(a, begin, end, initial))).alias("heat"))


def sparse_fold(log: DataFrame, a: float, initial: float = 1.0, record: str = "record_id") -> DataFrame:
    """record, heat: at each access the old estimate catches up over the gap, then ``a`` is added; at last it decays to the end."""
    begin, end = extent(log)
    seen = presence(log, record).groupBy(record).agg(F.array_sort(F.collect_set("slice")).alias("seen"))
    start = F.struct(F.lit(float(initial)).alias("e"), F.lit(begin - 1).cast("long").alias("t"))

    def step(acc, t):
        return F.struct((a + acc["e"] * F.pow(F.lit(1 - a), t - acc["t"])).alias("e"), t.alias("t"))

    return seen.select(record, F.aggregate("seen", start, step, lambda x: x["e"] * F.pow(F.lit(1 - a), F.lit(end) - x["t"])).alias("heat"))


def landmark_key(log: DataFrame, a: float, record: str = "record_id") -> DataFrame:
    """record, last_slice, key: ln(heat at the last access, older log forgotten) - last_slice * ln(1 - a).

    Orders records as heat does for every end, and neither underflows nor needs another decay when the log grows."""
    per = presence(log, record).withColumn("last", F.max("slice").over(Window.partitionBy(record)))
    at_last = F.sum(F.lit(a) * F.pow(F.lit(1 - a), F.col("last") - F.col("slice")))
    return per.groupBy(record).agg(F.max("slice").alias("last_slice"), (F.log(at_last) - F.max("slice") * F.lit(math.log(1 - a))).alias("key"))


def trajectory(log: DataFrame, a: float, initial: float = 1.0, record: str = "record_id") -> DataFrame:
    """record, slice, estimate: the estimate right after each of a record's own accesses.

    Within blocks of slices, weights are relative to the block's start so that no power overflows; a block adds what all
    earlier blocks decay to."""
    begin, end = extent(log)
    g, span = 1 - a, max(1, int(200 / -math.log(1 - a)))
    pairs = presence(log, record).withColumn("block", F.expr(f"(slice - {begin}) div {span}"))
    start = F.lit(begin) + F.col("block") * span
    inside = pairs.withColumn("w", F.sum(F.lit(a) * F.pow(F.lit(g), start - F.col("slice"))).over(Window.partitionBy(record, "block").orderBy("slice")))
    ends = pairs.groupBy(record, "block").agg(F.sum(F.lit(a) * F.pow(F.lit(g), start + F.lit(span) - 1 - F.col("slice"))).alias("s"))
    carried = ends.withColumnRenamed("block", "b0").alias("c")
    before = inside.alias("i").join(carried, (F.col(f"i.{record}") == F.col(f"c.{record}")) & (F.col("c.b0") < F.col("i.block")), "left")
    older = F.coalesce(F.sum(F.col("c.s") * F.pow(F.lit(g), F.col("i.slice") - (F.lit(begin) + (F.col("c.b0") + 1) * span - 1))), F.lit(0.0))
    return before.groupBy(F.col(f"i.{record}").alias(record), F.col("i.slice").alias("slice"), F.col("i.block").alias("block"), F.col("i.w").alias("w")).agg(older.alias("older")).select(
        record, "slice",
        (F.col("w") * F.pow(F.lit(g), F.col("slice") - (F.lit(begin) + F.col("block") * span)) + F.col("older") + initial * F.pow(F.lit(g), F.col("slice") - begin + 1)).alias("estimate"),
    )
