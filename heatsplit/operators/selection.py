"""Choosing the K largest, and K itself."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..session import staged

#: Up to here the K largest are taken by local tops and one merge; beyond it by counts in bins.
SMALL_K, BINS, GROUP_BINS = 10_000, 4096, 1024


def official(value: str = "heat", record: str = "record_id", digits: int = 12) -> list:
    """The order of all classifiers: value rounded, descending; then record, ascending."""
    return [F.round(value, digits).desc(), F.col(record).asc()]


def top_k(df: DataFrame, k: int, value: str = "heat", record: str = "record_id") -> DataFrame:
    """The k first rows in the official order.  Small k: each task keeps its own k and one merge decides.  Large k: bins find
    the k-th value, rows above it pass a filter and only ties at it are ordered."""
    if k <= 0:
        return df.limit(0)
    if k <= SMALL_K:
        return df.orderBy(*official(value, record)).limit(k)
    df, r = staged(df, "ranked"), F.round(value, 12)  # read several times
    kth = kth_largest(df.select(r.alias("v")), "v", k)
    if kth is None:
        return df
    above = df.where(r > kth)
    rest = df.where(r == kth).orderBy(record).limit(k - above.count())
    return above.unionAll(rest)


def ranked(df: DataFrame, k: int, value: str = "heat", record: str = "record_id") -> DataFrame:
    """top_k with its rank 1..k; ranks are made on k rows only, in one task for a small k and by ranges for a large one."""
    if k > SMALL_K:
        from .clock import with_sequence

        return with_sequence(top_k(df, k, value, record), official(value, record)).withColumn("rank", F.col("seq") + 1).drop("seq")
    return top_k(df, k, value, record).withColumn("rank", F.row_number().over(Window.orderBy(*official(value, record))).cast("long"))


def kth_largest(df: DataFrame, col: str, k: int, method: str = "auto") -> float | None:
    """The k-th largest value, or None if there are fewer rows.

    "sort" merges local tops; "histogram" counts BINS bins, goes into the bin that holds rank k and repeats until its rows
    are few or equal: about four aggregates over any number of rows."""
    if k <= 0:
        return None
    if method == "sort" or method == "auto" and k <= SMALL_K:
        row = df.select(col).where(F.col(col).isNotNull()).orderBy(F.desc(col)).limit(k).agg(F.count("*").alias("n"), F.min(col).alias("v")).first()
        return row["v"] if row["n"] == k else None
    found = df.agg(F.min(col).alias("lo"), F.max(col).alias("hi"), F.count(col).alias("n")).first()
    lo, hi, left = found["lo"], found["hi"], k
    if found["n"] < k:
        return None
    part = df.select(F.col(col).alias("v")).where(F.col("v").isNotNull())
    while lo < hi:
        width = (hi - lo) / BINS
        if width == 0 or lo + width == lo:
            break
        bin_of = F.least(F.floor((F.col("v") - lo) / width), F.lit(BINS - 1))
        counts = sorted(((r["b"], r["n"], r["lo"], r["hi"]) for r in part.groupBy(bin_of.alias("b")).agg(F.count("*").alias("n"), F.min("v").alias("lo"), F.max("v").alias("hi")).collect()), reverse=True)
        for _, n, low, high in counts:
            if left <= n:
                break
            left -= n
        lo, hi = low, high
        part = part.where(F.col("v").between(lo, hi))
        if n <= SMALL_K:
            return part.orderBy(F.desc("v")).limit(left).agg(F.min("v")).first()[0]
    return lo


def kth_largest_by_group(df: DataFrame, group: str, col: str, k: int) -> dict:
    """group -> its k-th largest value, for the groups that have k values.  Counts in bins, all groups at once, and each group
    goes on inside the bin that holds its rank k until the values there are equal; the driver sees a row per group and bin."""
    ends = df.groupBy(group).agg(F.min(col).alias("lo"), F.max(col).alias("hi"), F.count(col).alias("n")).collect()
    found, spans = {}, {r[group]: (r["lo"], r["hi"], k) for r in ends if r["n"] >= k > 0}
    while spans:
        for g, (lo, hi, _) in list(spans.items()):
            width = (hi - lo) / GROUP_BINS
            if lo == hi or lo + width == lo:
                found[g] = lo
                del spans[g]
        if not spans:
            break
        sent = F.broadcast(df.sparkSession.createDataFrame([(g, lo, hi, (hi - lo) / GROUP_BINS) for g, (lo, hi, _) in spans.items()], f"g_ {df.schema[group].dataType.simpleString()}, lo_ double, hi_ double, width_ double"))
        v = F.col(col)
        binned = df.join(sent, F.col(group) == F.col("g_")).where(v.between(F.col("lo_"), F.col("hi_"))).withColumn("b_", F.least(F.floor((v - F.col("lo_")) / F.col("width_")), F.lit(GROUP_BINS - 1)))
        bins = {}
        for r in binned.groupBy("g_", "b_").agg(F.count("*").alias("n"), F.min(v).alias("lo"), F.max(v).alias("hi")).collect():
            bins.setdefault(r["g_"], []).append((r["b_"], r["n"], r["lo"], r["hi"]))
        for g, counts in bins.items():
            left = spans[g][2]
            for _, n, lo, hi in sorted(counts, reverse=True):
                if left <= n:
                    spans[g] = (lo, hi, left)
                    break
                left -= n
    return found


def approx_kth(df: DataFrame, col: str, k: int, accuracy: int = 10_000) -> float | None:
    """The k-th largest within rank error n / accuracy."""
    n = df.count()
    return None if n < k else df.agg(F.percentile_approx(col, 1 - (k - 0.5) / n, accuracy)).first()[0]


def approx_distinct(df: DataFrame, col: str, rsd: float = 0.02) -> int:
    return df.agg(F.approx_count_distinct(col, rsd)).first()[0]


def rank_heat(df: DataFrame, within: str, value: str = "heat", record: str = "record_id") -> DataFrame:
    """All ranking functions of heat inside each group."""
    w = Window.partitionBy(within).orderBy(F.round(value, 12).desc(), F.asc(record))
    tied = Window.partitionBy(within).orderBy(F.round(value, 12).desc())
    return df.select(
        within, record, F.row_number().over(w).alias("row_number"), F.rank().over(tied).alias("rank"), F.dense_rank().over(tied).alias("dense_rank"),
        F.ntile(10).over(w).alias("decile"), F.round(F.percent_rank().over(tied), 9).alias("percent_rank"), F.round(F.cume_dist().over(tied), 9).alias("cume_dist"),
    )


def top_k_per_group(df: DataFrame, within: str, k: int, value: str = "heat", record: str = "record_id") -> DataFrame:
    w = Window.partitionBy(within).orderBy(*official(value, record))
    return df.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k)


def choose_k(mode: str, *, fraction: float | None = None, records: int | None = None, memory_bytes: int | None = None, record_bytes: int | None = None, heats: DataFrame | None = None, cut: float | None = None, counts: DataFrame | None = None, coverage: float | None = None) -> int:
    """How many records are to be hot.

    "fraction" of ``records``; "memory": what fits; "break_even": records with heat of at least ``cut``; "coverage": the fewest
    records (by ``n`` in ``counts``) that take ``coverage`` of all accesses, from a histogram of counts."""
    if mode == "fraction":
        return math.ceil(fraction * records)
    if mode == "memory":
        return memory_bytes // record_bytes
    if mode == "break_even":
        return heats.where(F.col("heat") >= cut).count()
    if mode == "coverage":
        hist = sorted(((r["n"], r["c"]) for r in counts.groupBy("n").agg(F.count("*").alias("c")).collect()), reverse=True)  # a row per distinct count
        want, k = coverage * sum(n * c for n, c in hist), 0
        for n, c in hist:
            if want <= n * c:
                return k + math.ceil(want / n)
            want, k = want - n * c, k + c
        return k
    raise ValueError(f"no such mode: {mode}")
