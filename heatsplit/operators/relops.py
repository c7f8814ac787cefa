"""Relational operators around hot sets, each one declarative expression."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def project(df: DataFrame, tbl: str, key: str) -> DataFrame:
    """Composite and text keys of records."""
    return df.select(F.concat_ws(":", F.lit(tbl), F.col(key).cast("string")).alias("record_key"), F.struct(F.lit(tbl).alias("tbl"), F.col(key).alias("key")).alias("record_id"))


def restrict(df: DataFrame, *conditions: Column | str) -> DataFrame:
    for c in conditions:
        df = df.where(c)
    return df


def enrich(log: DataFrame, dim: DataFrame, left: str, right: str, strategy: str | None = None, how: str = "inner") -> DataFrame:
    """log joined with a dimension; ``strategy``: broadcast, merge, shuffle_hash, or None for the optimiser's choice."""
    dim = dim.hint(strategy) if strategy else dim
    return log.join(dim, log[left] == dim[right], how)


def asof(left: DataFrame, right: DataFrame, by: str, ts: str, value: str) -> DataFrame:
    """Each left row with the newest ``value`` of ``right`` at or before its time; one sort of the union, no join."""
    cols = [c for c in left.columns]
    both = left.withColumn("value_", F.lit(None).cast(dict(right.dtypes)[value])).withColumn("side_", F.lit(1)).unionByName(
        right.select(by, ts, F.col(value).alias("value_"), F.lit(0).alias("side_")), allowMissingColumns=True)
    w = Window.partitionBy(by).orderBy(ts, "side_").rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn(value, F.last("value_", ignorenulls=True).over(w)).where("side_ = 1").select(*cols, value)


def interval(left: DataFrame, right: DataFrame, on: Column, ts_left: Column, ts_right: Column, days: int) -> DataFrame:
    """Equal keys whose right time lies within ``days`` after the left one."""
    return left.join(right, on & (ts_right >= ts_left) & (ts_right <= ts_left + F.expr(f"INTERVAL {days} DAYS")))


def profile(df: DataFrame, by: str, value: str) -> DataFrame:
    return df.groupBy(by).agg(F.count("*").alias("n"), F.round(F.sum(value), 4).alias("total"), F.round(F.avg(value), 6).alias("mean"), F.round(F.stddev(value), 6).alias("deviation"), F.round(F.min(value), 6).alias("least"), F.round(F.max(value), 6).alias("most"))


def last_access(df: DataFrame, by: str, ts: str, what: str, tie: str) -> DataFrame:
    """Newest and oldest value, errors and whether any, per key."""
    order = F.struct(ts, tie)
    return df.groupBy(by).agg(F.max_by(what, order).alias("newest"), F.min_by(what, order).alias("oldest"), F.count_if(F.col(what) == "error").alias("errors"), F.bool_or(F.col(what) == "purchase").alias("bought"), F.array_join(F.array_sort(F.collect_set(what)), ",").alias("kinds"))


def heat_cube(df: DataFrame, keys: list[str], value: str, kind: str = "cube", digits: int = 8) -> DataFrame:
    grouped = df.cube(*keys) if kind == "cube" else df.rollup(*keys)
    return grouped.agg(F.grouping_id().alias("level"), F.count("*").alias("records"), F.round(F.sum(value), digits).alias("total_heat"))


def pivot_heat(df: DataFrame, row: Column, column: str, values: list) -> DataFrame:
    return df.groupBy(row.alias("row")).pivot(column, values).agg(F.count(F.lit(1))).na.fill(0)


def unpivot(df: DataFrame, ids: list[str], values: list[str], name: str, value: str) -> DataFrame:
    return df.unpivot(ids, values, name, value)


def access_gaps(raw: DataFrame, record: str = "record_id") -> DataFrame:
    """Gap to the previous and next access of the record, with its first and second access."""
    w = Window.partitionBy(record).orderBy("seq")
    whole = w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return raw.select("seq", record, (F.col("seq") - F.lag("seq").over(w)).alias("since"), (F.lead("seq").over(w) - F.col("seq")).alias("until"), F.first("seq").over(whole).alias("first_seq"), F.nth_value("seq", 2).over(whole).alias("second_seq"), F.last("seq").over(whole).alias("last_seq"))


def moving_rate(df: DataFrame, by: str, order: str, hit: Column, rows: int) -> DataFrame:
    """Running and moving hit counts."""
    w = Window.partitionBy(by).orderBy(order)
    h = hit.cast("int")
    return df.select(by, order, F.sum(h).over(w.rowsBetween(Window.unboundedPreceding, 0)).alias("running"), F.round(F.avg(h).over(w.rowsBetween(-(rows - 1), 0)), 9).alias("moving"))


def per_day(df: DataFrame, by: str, ts: str) -> DataFrame:
    """Accesses of the same key in the day before, by a range of seconds."""
    seconds = F.unix_seconds(F.col(ts).cast("timestamp"))
    w = Window.partitionBy(by).orderBy(seconds).rangeBetween(-86_400, 0)
    return df.select(by, "event_id", F.count("*").over(w).alias("in_day"))


def text_keys(pages: DataFrame, url: str = "url") -> DataFrame:
    """Hosts of URLs as records, with their accesses."""
    host = F.regexp_extract(url, r"^[a-z]+://([^/?#]+)", 1)
    return pages.groupBy(F.lower(host).alias("host")).agg(F.count("*").alias("n"), F.max(F.length(url)).alias("longest"), F.count_if(F.col(url).like("%.html%")).alias("html"), F.max(F.size(F.split(url, "/"))).alias("parts"))


def calendar(df: DataFrame, ts: str) -> DataFrame:
    return df.groupBy(F.date_format(F.date_trunc("month", F.col(ts)), "yyyy-MM").alias("month")).agg(F.count("*").alias("n"), F.min(F.datediff(F.col(ts), F.lit("1990-01-01").cast("date"))).alias("first_day"), F.sum(F.dayofweek(ts)).alias("weekdays"))


def json_key(events: DataFrame) -> DataFrame:
    """A field of a JSON column as the record."""
    return events.select(F.col("event_id").alias("seq"), F.get_json_object("props", "$.k").cast("long").alias("record_id"), F.from_json("props", "k long")["k"].alias("parsed"))


def above_group_mean(heats: DataFrame, within: str) -> DataFrame:
    """Records hotter than the mean of their group."""
    mean = heats.groupBy(within).agg(F.avg("heat").alias("mean_heat"))
    return heats.join(mean, within).where(F.round("heat", 9) > F.round("mean_heat", 9)).select("record_id", within)


def bands(heats: DataFrame, hot: float, lukewarm: float) -> DataFrame:
    band = F.when(F.round("heat", 9) >= hot, "hot").when(F.round("heat", 9) >= lukewarm, "lukewarm").otherwise("cold")
    return heats.select("record_id", band.alias("band"), F.coalesce(F.nullif(band, F.lit("cold")), F.lit("-")).alias("kept_as"))
