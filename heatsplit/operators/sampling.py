"""Samples of an access log; coins are hashes, so a sample is the same in every run."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.workloads import coin


def by_transaction(raw: DataFrame, rate: float, seed: str = "3", txn: str = "txn_id") -> DataFrame:
    """All accesses of a transaction or none."""
    return raw.where(coin(seed, rate, txn))


def by_access(raw: DataFrame, rate: float, seed: str = "3") -> DataFrame:
    """Each access by its own coin."""
    return raw.where(coin(seed, rate, "seq"))


def by_stratum(raw: DataFrame, column: str, rates: dict, seed: int = 7) -> DataFrame:
    return raw.sampleBy(column, rates, seed)


def realised(raw: DataFrame, sampled: DataFrame) -> DataFrame:
    """One row: accesses, kept accesses and the share of log writes saved."""
    one = raw.agg(F.count("*").alias("accesses")).crossJoin(F.broadcast(sampled.agg(F.count("*").alias("kept"))))
    return one.withColumn("saved", F.round(1 - F.col("kept") / F.col("accesses"), 9))
