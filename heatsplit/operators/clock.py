"""Access ordinals and time slices."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..session import staged

_ROW_BITS = 33


def with_sequence(df: DataFrame, order_cols: list[str | Column], method: str = "offsets", partitions: int | None = None) -> DataFrame:
    """Adds ``seq``, the position 0, 1, ... of each row in the order of ``order_cols`` (equal rows are interchangeable).

    "offsets" sorts ranges in parallel and adds to each row's place in its range the rows of the ranges before it (one
    number per range on the driver).  "window" numbers all rows in one task, for tests."""
    if method == "window":
        return df.withColumn("seq", (F.row_number().over(Window.orderBy(*order_cols)) - 1).cast("long"))
    parts = partitions or int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    ranged = df.repartitionByRange(parts, *order_cols).sortWithinPartitions(*order_cols)
    ranged = staged(ranged.withColumn("place_", F.monotonically_increasing_id()), "ranged")
    part = F.shiftright("place_", _ROW_BITS)
    counts = sorted((r["p"], r["n"]) for r in ranged.groupBy(part.alias("p")).agg(F.count("*").alias("n")).collect())
    before, total = [], 0
    for p, n in counts:
        before += [F.lit(p), F.lit(total).cast("long")]
        total += n
    if not before:
        return ranged.withColumn("seq", F.col("place_")).drop("place_")
    offset = F.element_at(F.create_map(*before), part)
    return ranged.withColumn("seq", offset + F.col("place_").bitwiseAND((1 << _ROW_BITS) - 1)).drop("place_")


def assign_slices(df: DataFrame, size: int, clock: str = "raw") -> DataFrame:
    """Adds ``slice``, the access ordinal divided by ``size``.  "raw" keeps ordinals taken before sampling; "logged" numbers
    the rows that are left anew."""
    if clock == "logged":
        df = with_sequence(df.drop("slice").withColumnRenamed("seq", "seq_raw"), ["seq_raw"])
    return df.withColumn("slice", F.expr(f"seq div {int(size)}"))


def assign_slices_by_time(df: DataFrame, ts: str, width_seconds: int) -> DataFrame:
    """Adds ``slice``, the number of whole periods of ``width_seconds`` since 1970."""
    return df.withColumn("slice", F.expr(f"unix_micros(cast({ts} as timestamp)) div {int(width_seconds) * 1_000_000}"))


def presence(log: DataFrame, record: str = "record_id") -> DataFrame:
    """Distinct (record, slice) pairs: an access counts once in a slice."""
    return log.select(record, "slice").dropDuplicates()


def extent(log: DataFrame) -> tuple[int, int] | None:
    """First and last slice, or None for an empty log; Parquet footers answer it where the source pushes aggregates down."""
    row = log.agg(F.min("slice").alias("b"), F.max("slice").alias("t")).first()
    return None if row["b"] is None else (row["b"], row["t"])


def slice_age(end: int | Column) -> Column:
    return (end if isinstance(end, Column) else F.lit(end)) - F.col("slice")
