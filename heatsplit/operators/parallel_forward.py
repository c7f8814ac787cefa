"""The full scan in parallel: split by record, or by ranges of slices."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import selection, smoothing
from .classification import Classification
from .clock import extent, presence


def by_record(log: DataFrame, k: int, a: float, n: int, initial: float = 1.0) -> Classification:
    """Hash the records to n parts; each part counts presence, sums heat and keeps its own k; one merge decides."""
    return Classification(selection.top_k(smoothing.heat(log, a, initial=initial, partitions=n), k), k)


def segment_of(begin: int, end: int, n: int) -> tuple[Column, Column, int]:
    """Segment of a slice and last slice of the segment, for n segments of equal numbers of slices."""
    length = -(-(end - begin + 1) // n)
    segment = F.expr(f"(slice - {begin}) div {length}")
    return segment, F.least(F.lit(begin) + (segment + 1) * length - 1, F.lit(end)), length


def segment_summaries(log: DataFrame, a: float, n: int, record: str = "record_id") -> DataFrame:
    """segment, record, partial, seg_end: each segment's part of the heat at the segment's last slice.  A segment depends on
    no other, so summaries of old segments are kept and never read again from the log."""
    begin, end = extent(log)
    segment, seg_end, _ = segment_of(begin, end, n)
    pairs = presence(log, record).withColumn("segment", segment).withColumn("seg_end", seg_end)
    return pairs.groupBy("segment", record).agg(F.sum(smoothing.weight(a, F.col("seg_end"))).alias("partial"), F.max("seg_end").alias("seg_end"))


def merge_segments(summaries: DataFrame, a: float, end: int, begin: int, initial: float = 1.0, record: str = "record_id") -> DataFrame:
    """record, heat at ``end``: each summary decays from its segment's end; the assumed first estimate is added once."""
    decayed = F.col("partial") * F.pow(F.lit(1 - a), F.lit(end) - F.col("seg_end"))
    return summaries.groupBy(record).agg((F.sum(decayed) + smoothing.tail(a, begin, end, initial)).alias("heat"))


def by_slices(log: DataFrame, k: int, a: float, n: int, initial: float = 1.0, tables: str = "private") -> Classification:
    """Segments of slices in parallel, then one merge.  "private": a table of entries for each segment; "shared": one table
    for all, which is the plain aggregate."""
    if tables == "shared":
        return Classification(selection.top_k(smoothing.heat(log, a, initial=initial), k), k)
    found = extent(log)
    if found is None:
        return Classification(log.select("record_id", F.lit(0.0).alias("heat")).limit(0), k)
    heats = merge_segments(segment_summaries(log, a, n), a, found[1], found[0], initial)
    return Classification(selection.top_k(heats, k), k)
