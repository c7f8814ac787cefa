"""What is done with a hot set: split tables, and changes since the last one."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Records of a hot set that are broadcast to the split; larger sets are joined by shuffle.
MOST_SENT = 1_000_000


def split(table: DataFrame, hot: DataFrame, key: str) -> tuple[DataFrame, DataFrame]:
    """Rows of ``table`` whose key is hot, and the others (null keys are cold)."""
    ids = hot.select(F.col("record_id").alias(key)).distinct()
    ids = F.broadcast(ids) if ids.count() <= MOST_SENT else ids
    return table.join(ids, key, "left_semi"), table.join(ids, key, "left_anti")


def write_tiers(table: DataFrame, hot: DataFrame, key: str, path: str) -> None:
    """Both parts as Parquet under tier=hot and tier=cold, in one pass over the table."""
    ids = hot.select(F.col("record_id").alias(key), F.lit("hot").alias("tier")).distinct()
    table.join(ids, key, "left").withColumn("tier", F.coalesce("tier", F.lit("cold"))).write.mode("overwrite").partitionBy("tier").parquet(path)


def delta(old: DataFrame, new: DataFrame) -> DataFrame:
    """record_id, change: promote, demote or stay."""
    a, b = old.select("record_id", F.lit(1).alias("was")), new.select("record_id", F.lit(1).alias("is"))
    change = F.when(F.col("was").isNull(), "promote").when(F.col("is").isNull(), "demote").otherwise("stay")
    return a.join(b, "record_id", "full").select("record_id", change.alias("change"))


def compare(a: DataFrame, b: DataFrame) -> DataFrame:
    """Sizes of the set operations on two hot sets."""
    a, b = a.select("record_id"), b.select("record_id")
    made = {"intersect": a.intersect(b), "except": a.exceptAll(b), "union": a.union(b).distinct(), "union_all": a.unionAll(b), "intersect_all": a.intersectAll(b), "by_name": a.unionByName(b)}
    out = None
    for name, frame in made.items():
        one = frame.agg(F.count("*").alias("n")).select(F.lit(name).alias("operation"), "n")
        out = one if out is None else out.unionAll(one)
    return out
