"""Standard errors and distributions of the estimators."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def es_standard_error(p: Column | float, a: float) -> Column | float:
    """Of exponential smoothing for a record seen in a slice with probability p: sqrt(a p (1-p) / (2-a))."""
    inside = p * (1 - p) * a / (2 - a)
    return F.sqrt(inside) if isinstance(inside, Column) else math.sqrt(inside)


def es_curve(spark: SparkSession, a: float, steps: int = 100) -> DataFrame:
    p = F.col("id") / F.lit(float(steps))
    return spark.range(steps + 1).select(F.round(p, 6).alias("p"), F.round(es_standard_error(p, a), 9).alias("standard_error"))


def lru_k_pmf(spark: SparkSession, ps: list[float], k: int, dmax: int) -> DataFrame:
    """p, d, probability: the k-th last access lies d slices back, C(d-1, k-1) p^k (1-p)^(d-k), in logarithms.

    The log of the binomial is a sum that grows along d: a window over each p."""
    from pyspark.sql import Window

    grid = spark.createDataFrame([(float(p),) for p in ps], "p double").select("p", F.explode(F.sequence(F.lit(k), F.lit(dmax))).alias("d"))
    step = F.when(F.col("d") == k, F.lit(0.0)).otherwise(F.log(F.col("d") - 1) - F.log(F.col("d") - k))
    log_c = F.sum(step).over(Window.partitionBy("p").orderBy("d"))
    return grid.select("p", "d", F.exp(log_c + k * F.log("p") + (F.col("d") - k) * F.log(1 - F.col("p"))).alias("probability"))


def lru_k_distribution(spark: SparkSession, ps: list[float], k: int = 2, estimator: str = "ratio", dmax: int = 5000) -> DataFrame:
    """p, mean and standard error of an LRU-k estimate.  "ratio": k/d; "unbiased": (k-1)/(d-1); "gap": one over the distance
    of the last two accesses (k = 1 law of the gap)."""
    if estimator == "gap":
        k, value = 1, 1 / F.col("d")
    elif estimator == "unbiased":
        value = F.lit(float(k - 1)) / (F.col("d") - 1)
    else:
        value = F.lit(float(k)) / F.col("d")
    pmf = lru_k_pmf(spark, ps, k, dmax).withColumn("e", value)
    m, m2 = F.sum(F.col("probability") * F.col("e")), F.sum(F.col("probability") * F.col("e") * F.col("e"))
    return pmf.groupBy("p").agg(F.sum("probability").alias("mass"), m.alias("mean"), F.sqrt(F.greatest(m2 - m * m, F.lit(0.0))).alias("standard_error"))


def equal_accuracy_k(p: float, a: float) -> float:
    """The number of remembered accesses at which LRU-k is about as accurate as smoothing: (2-a) p / a."""
    return (2 - a) * p / a


def empirical_error(heats: DataFrame, truth: DataFrame) -> DataFrame:
    """records, bias, rmse of heats against true rates (record_id, p)."""
    e = F.col("heat") - F.col("p")
    return heats.join(truth, "record_id").agg(F.count("*").alias("records"), F.round(F.avg(e), 9).alias("bias"), F.round(F.sqrt(F.avg(e * e)), 9).alias("rmse"))
