"""Accuracy: hit rates, their loss, agreement of hot sets, footprint."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .parallel_forward import segment_of
from .clock import extent, with_sequence


def of_set(raw: DataFrame, hot: DataFrame) -> DataFrame:
    """accesses, hits, hit_rate of all accesses (also when the log was a sample).  Accesses are counted by record first, so
    the join has a row per record."""
    per = raw.groupBy("record_id").agg(F.count("*").alias("n"))
    marked = per.join(hot.select("record_id", F.lit(1).alias("hot")), "record_id", "left")
    return marked.agg(F.sum("n").alias("accesses"), F.coalesce(F.sum(F.when(F.col("hot") == 1, F.col("n"))), F.lit(0)).alias("hits")).withColumn("hit_rate", F.round(F.col("hits") / F.col("accesses"), 9))


def of_trace(simulated: DataFrame) -> DataFrame:
    """Hit rate of simulations, shards together."""
    return simulated.groupBy("policy", "capacity", "rate").agg(F.sum("accesses").alias("accesses"), F.sum("hits").alias("hits")).withColumn("hit_rate", F.round(F.col("hits") / F.col("accesses"), 9))


def curve(ranked: DataFrame, counts: DataFrame, ks: list[int], order: list) -> DataFrame:
    """k, hits, hit_rate for all sizes in one pass: records that a method ranks (by ``order``), with their counts.  Records
    outside the ranking come last and never hit."""
    total = counts.agg(F.sum("n").alias("accesses"))
    placed = with_sequence(ranked, order).withColumn("place", F.col("seq") + 1).where(F.col("place") <= max(ks, default=0))
    grid = ranked.sparkSession.createDataFrame([(int(k),) for k in ks], "k long")
    hits = F.broadcast(grid).join(placed.join(counts, "record_id"), F.col("place") <= F.col("k")).groupBy("k").agg(F.sum("n").alias("hits"))
    return hits.crossJoin(F.broadcast(total)).select("k", "hits", F.round(F.col("hits") / F.col("accesses"), 9).alias("hit_rate"))


def loss(perfect_curve: DataFrame, method_curve: DataFrame, method: str) -> DataFrame:
    """method, k, perfect, hit_rate, loss in hit rate."""
    p = perfect_curve.select("k", F.col("hit_rate").alias("perfect"))
    return method_curve.join(p, "k").select(F.lit(method).alias("method"), "k", "perfect", "hit_rate", F.round(F.col("perfect") - F.col("hit_rate"), 9).alias("loss"))


def agreement(hot: DataFrame, truth: DataFrame) -> DataFrame:
    """found, true, both, misclassified, precision, recall and Jaccard of two sets of records."""
    a, b = hot.select("record_id", F.lit(1).alias("h")), truth.select("record_id", F.lit(1).alias("t"))
    n = a.join(b, "record_id", "full").agg(F.count("h").alias("found"), F.count("t").alias("true"), F.count_if((F.col("h") == 1) & (F.col("t") == 1)).alias("both"))
    div = lambda x, y: F.round(F.try_divide(x, y), 9)
    either = F.col("found") + F.col("true") - F.col("both")
    return n.select("found", "true", "both", (either - F.col("both")).alias("misclassified"), div(F.col("both"), F.col("found")).alias("precision"), div(F.col("both"), F.col("true")).alias("recall"), div(F.col("both"), either).alias("jaccard"))


def rank_correlation(a: DataFrame, b: DataFrame, value_a: str, value_b: str) -> DataFrame:
    """Spearman correlation of two rankings of the same records (Pearson of average ranks)."""
    both = a.select("record_id", F.col(value_a).alias("va")).join(b.select("record_id", F.col(value_b).alias("vb")), "record_id")
    for v, r in (("va", "ra"), ("vb", "rb")):
        both = with_sequence(both, [F.desc(v)]).withColumn(r, F.avg("seq").over(Window.partitionBy(v))).drop("seq")
    return both.agg(F.round(F.corr("ra", "rb"), 9).alias("spearman"))


def entries_forward(log: DataFrame) -> DataFrame:
    """Table entries of the full scan: distinct records."""
    return log.agg(F.countDistinct("record_id").alias("entries"))


def entries_forward_parallel(log: DataFrame, n: int) -> DataFrame:
    """Table entries of the scan by n ranges of slices: distinct (segment, record) pairs."""
    begin, end = extent(log)
    return log.select(segment_of(begin, end, n)[0].alias("segment"), "record_id").distinct().agg(F.count("*").alias("entries"))
