"""Rankings to compare with: true counts, last accesses, window counts, chance."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..sources.workloads import hashed
from . import selection
from .clock import with_sequence


def counts(raw: DataFrame) -> DataFrame:
    return raw.groupBy("record_id").agg(F.count("*").alias("n"))


def perfect(raw: DataFrame, k: int, truth: str = "counts", pmf: DataFrame | None = None) -> DataFrame:
    """The k records of most accesses ("counts"), or of highest known probability ("pmf": record_id, p)."""
    table, col = (counts(raw), "n") if truth == "counts" else (pmf, "p")
    return table.orderBy(F.desc(col), "record_id").limit(k)


def last_accesses(raw: DataFrame, k: int) -> DataFrame:
    """record_id, times: the ordinals of the last k accesses, newest first."""
    place = F.row_number().over(Window.partitionBy("record_id").orderBy(F.desc("seq")))
    return raw.select("record_id", "seq").withColumn("place", place).where(F.col("place") <= k).groupBy("record_id").agg(F.sort_array(F.collect_list("seq"), asc=False).alias("times"))


def lru_k_rank(raw: DataFrame, k: int = 2, mode: str = "gap") -> DataFrame:
    """record_id, distance, last, rank by LRU-k.

    "gap": the distance between the last and the k-th last access; "backward": from the end of the log to the k-th last.
    Records of fewer accesses come last, the most recent first."""
    end = raw.agg(F.max("seq").alias("e"))
    per = last_accesses(raw, k).crossJoin(F.broadcast(end))  # one row
    enough = F.size("times") >= k
    kth = F.try_element_at("times", F.lit(k))
    distance = F.when(enough, (F.element_at("times", 1) if mode == "gap" else F.col("e")) - kth)
    ranked = per.select("record_id", distance.alias("distance"), F.element_at("times", 1).alias("last"))
    ranked = with_sequence(ranked, [F.asc_nulls_last("distance"), F.desc("last"), F.asc("record_id")])
    return ranked.withColumn("rank", F.col("seq") + 1).drop("seq")


def lru_k_hot(raw: DataFrame, hot: int, k: int = 2, mode: str = "backward") -> DataFrame:
    """The ``hot`` first records of the ranking, without ranking all."""
    end = raw.agg(F.max("seq").alias("e"))
    per = last_accesses(raw, k).crossJoin(F.broadcast(end))
    kth = F.try_element_at("times", F.lit(k))
    distance = F.when(F.size("times") >= k, (F.element_at("times", 1) if mode == "gap" else F.col("e")) - kth)
    return per.select("record_id", distance.alias("distance"), F.element_at("times", 1).alias("last")).orderBy(F.asc_nulls_last("distance"), F.desc("last"), "record_id").limit(hot)


def lfu(raw: DataFrame, last: int) -> DataFrame:
    """record_id, n: accesses among the ``last`` newest."""
    end = raw.agg(F.max("seq")).first()[0] or 0
    return counts(raw.where(F.col("seq") > end - last))


def random_k(raw: DataFrame, k: int, seed: str = "9") -> DataFrame:
    return raw.select("record_id").distinct().orderBy(hashed(seed, "record_id"), "record_id").limit(k)


def es_hot(log: DataFrame, k: int, a: float) -> DataFrame:
    from . import smoothing

    return selection.top_k(smoothing.heat(log, a), k)
