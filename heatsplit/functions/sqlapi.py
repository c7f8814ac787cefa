"""Views and functions for SQL users."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..sources import logio, workloads

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "pages", "conversations")

_PRESENCE = T.StructType().add("record_id", T.LongType()).add("slice", T.LongType())


@F.pandas_udf(T.DoubleType())
def decay(age: pd.Series, a: pd.Series) -> pd.Series:
    """(1 - a) ** age; the column expression does the same without Python and is what the operators use."""
    return (1 - a) ** age


@F.pandas_udf(T.DoubleType())
def heat_udaf(slice_: pd.Series, a: pd.Series, end: pd.Series) -> float:
    """Heat of one record's slices (repeated slices count once), as a check of the built-in aggregate."""
    return float((a.iloc[0] * (1 - a.iloc[0]) ** (end.iloc[0] - slice_.drop_duplicates())).sum()) if len(slice_) else 0.0


@F.udtf(returnType=_PRESENCE)
class PresenceRows:
    """(record, array of slices) to distinct (record, slice) rows."""

    def eval(self, record: int, slices: list):
        for s in sorted(set(slices or ())):
            yield record, s


@F.udtf(returnType=_PRESENCE)
class MarkerRows:
    """A marker log's entries (first slice, then ids with null at each boundary) to (record, slice) rows."""

    def eval(self, entries: list):
        if entries:
            at = entries[0]
            for x in entries[1:]:
                if x is None:
                    at += 1
                else:
                    yield x, at


@F.udtf(returnType=T.StructType().add("d", T.IntegerType()).add("probability", T.DoubleType()))
class LruKPmf:
    """Law of the distance d of the k-th last access for a record of rate p."""

    def eval(self, p: float, k: int, dmax: int):
        prob = p**k
        for d in range(k, dmax + 1):
            yield d, prob
            prob *= (1 - p) * d / (d - k + 1)


def register(spark: SparkSession, sf_dir: str, slice_size: int = 20) -> None:
    """Views of all tables, of the part log (raw_trace, access_log), and the functions under SQL names."""
    for name in TABLES:
        logio.read_table(spark, sf_dir, name).createOrReplaceTempView(name)
    raw = workloads.raw_trace(spark, sf_dir)
    raw.createOrReplaceTempView("raw_trace")
    raw.selectExpr("record_id", f"seq div {slice_size} AS slice").distinct().createOrReplaceTempView("access_log")
    spark.udf.register("decay", decay)
    spark.udf.register("heat_of", heat_udaf)
    spark.udtf.register("presence_rows", PresenceRows)
    spark.udtf.register("marker_rows", MarkerRows)
    spark.udtf.register("lru_k_pmf", LruKPmf)


def hot_records(spark: SparkSession, view: str, k: int, a: float) -> DataFrame:
    """The hot set of a view (record_id, slice) as one SQL statement."""
    return spark.sql(
        f"""SELECT record_id, heat, rank FROM (
              SELECT record_id, heat, row_number() OVER (ORDER BY round(heat, 12) DESC, record_id) AS rank FROM (
                SELECT record_id, sum({a} * pow({1 - a}, e - slice)) + max(pow({1 - a}, e - b + 1)) AS heat
                FROM (SELECT DISTINCT record_id, slice FROM {view}) CROSS JOIN (SELECT max(slice) AS e, min(slice) AS b FROM {view})
                GROUP BY record_id)) WHERE rank <= {k}"""
    )
