"""When a record earns its place in memory."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

GIB = float(1 << 30)
#: Overheads of caching every access that the evaluation reports: CPU share of a queue update, bytes per record.
QUEUE_CPU_SHARE, QUEUE_BYTES = 0.25, 16


def break_even_seconds(device_price: float, device_reads_per_second: float, dram_price_per_gib: float, record_bytes: float | Column, device_price_per_gib: float = 0.0):
    """Time between accesses at which memory and device cost the same: price of an access a second over the price of the
    record's memory (less what its place on the device costs)."""
    return device_price / device_reads_per_second / (record_bytes * (dram_price_per_gib - device_price_per_gib) / GIB)


def heat_cut(slice_seconds: float, break_even: float) -> float:
    """A record is worth memory if its heat (rate per slice) is at least this."""
    return min(1.0, slice_seconds / break_even)


def storage_cost(df: DataFrame, dram_price_per_gib: float, flash_price_per_gib: float, gib: str = "gib") -> DataFrame:
    """Adds dram_cost, flash_cost and their ratio for sizes in GiB."""
    return df.withColumn("dram_cost", F.col(gib) * dram_price_per_gib).withColumn("flash_cost", F.col(gib) * flash_price_per_gib).withColumn("ratio", F.lit(dram_price_per_gib / flash_price_per_gib))


def cache_overhead(n_records: int | Column, access_cost: float = 1.0):
    """(bytes of queue links, cost of an access with its queue update)."""
    return n_records * QUEUE_BYTES, access_cost * (1 + QUEUE_CPU_SHARE)
