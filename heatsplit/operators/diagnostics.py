"""Warnings where classification from a log does not apply."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import forward, hitrate
from .clock import extent


def volatility(log: DataFrame, k: int, a: float, windows: int) -> DataFrame:
    """window, jaccard: overlap of the hot sets at the ends of successive windows of slices; low values mean rapid change."""
    begin, end = extent(log)
    size = -(-(end - begin + 1) // windows)
    sets, out = [], None
    for w in range(windows):
        last = min(end, begin + (w + 1) * size - 1)
        sets.append(forward.classify(log.where(F.col("slice").between(begin + w * size, last)), k, a, last, begin + w * size).hot)
    for w in range(1, windows):
        one = hitrate.agreement(sets[w], sets[w - 1]).select(F.lit(w).alias("window"), "jaccard")
        out = one if out is None else out.unionAll(one)
    return out


def sample_floor(p: float, a: float, rate: float) -> dict[str, float | bool]:
    """Whether a record of true rate p per slice still stands out of its standard error when a share ``rate`` of accesses is
    logged: the expected estimate, its error, and their ratio."""
    q = p * rate
    se = (a * q * (1 - q) / (2 - a)) ** 0.5
    return {"estimate": q, "standard_error": se, "ratio": q / se if se else 0.0, "reliable": bool(se and q >= 2 * se)}
