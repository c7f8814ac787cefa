"""Access logs as streams: buffered logging, windows, live heat, incremental summaries."""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..operators import parallel_forward, smoothing
from ..session import shared_root


def events_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events table as a file stream, with times that watermarks accept."""
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    stream = spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").option("maxFilesPerTrigger", 1).parquet(sf_dir)
    return stream.withColumn("ts", F.col("ts").cast("timestamp"))


def fresh(spark: SparkSession, name: str) -> str:
    return f"{shared_root(spark)}/stream-{uuid.uuid4().hex}/{name}"


def drain(stream: DataFrame, path: str, mode: str = "append") -> DataFrame:
    """Run a stream to the end of its source and give the table it wrote.  In "complete" mode each batch replaces the table; in
    "update" mode rows carry ``batch``, and a key's newest batch holds."""
    spark = stream.sparkSession

    def put(batch: DataFrame, number: int) -> None:
        if mode == "update":
            batch = batch.withColumn("batch", F.lit(number))
        batch.write.mode("overwrite" if mode == "complete" else "append").parquet(f"{path}/data")

    stream.writeStream.outputMode(mode).foreachBatch(put).option("checkpointLocation", f"{path}/checkpoint").trigger(availableNow=True).start().awaitTermination()
    return spark.read.parquet(f"{path}/data")


def log_sink(stream: DataFrame, path: str, size: int, bucket_slices: int = 64):
    """Append accesses (seq, record_id) as a log in folders by bucket of slices; starts the query and returns it."""
    log = stream.select("record_id", "seq", F.expr(f"seq div {size}").alias("slice")).withColumn("slice_bucket", F.expr(f"slice div {bucket_slices}"))
    return log.writeStream.format("parquet").partitionBy("slice_bucket").option("path", f"{path}/log").option("checkpointLocation", f"{path}/checkpoint").trigger(availableNow=True).start()


def compact(spark: SparkSession, path: str, out: str) -> None:
    """Rewrite the small files of a streamed log, one sorted file for each bucket."""
    spark.read.parquet(f"{path}/log").repartition("slice_bucket").sortWithinPartitions("slice_bucket", F.desc("slice")).write.mode("overwrite").partitionBy("slice_bucket").parquet(out)


LIVE = "record_id long, last_slice long, heat double"


def live_heat(stream: DataFrame, a: float, floor: float = 0.0) -> DataFrame:
    """Heat kept up inline: a state of (last slice, heat) for each record, updated in every batch (record_id, slice).

    Late slices (before the record's last) are added with the weight they have by now.  A state whose heat falls under
    ``floor`` is dropped, which bounds both the state and the error."""

    def update(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        g = 1 - a
        last, heat, seen = state.get if state.exists else (None, 0.0, [])
        seen = set(seen)
        for s in sorted({int(x) for f in frames for x in f["slice"]} - seen):
            if last is None or s > last:
                heat, last = a + (heat * g ** (s - last) if last is not None else 0.0), s
            else:
                heat += a * g ** (last - s)
            seen.add(s)
        recent = sorted(x for x in seen if x >= last - 2)  # a slice may be split over batches
        if heat < floor:
            state.remove()
        else:
            state.update((last, heat, recent))
        yield pd.DataFrame({"record_id": [key[0]], "last_slice": [last], "heat": [heat]})

    return stream.groupBy("record_id").applyInPandasWithState(update, LIVE, "last long, heat double, seen array<long>", "update", GroupStateTimeout.NoTimeout)


def heat_at(live: DataFrame, a: float, end: int, begin: int, initial: float = 1.0) -> DataFrame:
    """Heat of live states at one end, as the batch classifiers define it."""
    decayed = F.col("heat") * F.pow(F.lit(1 - a), F.lit(end) - F.col("last_slice"))
    return live.select("record_id", (decayed + smoothing.tail(a, begin, end, initial)).alias("heat"))


def windowed(stream: DataFrame, kind: str, *, delay: str = "1 hour", by: str | None = None) -> DataFrame:
    """Accesses by tumbling days, sliding six hours each hour, or sessions of 30 minutes; rows later than ``delay`` are dropped."""
    marked = stream.withWatermark("ts", delay)
    window = {"tumbling": F.window("ts", "1 day"), "sliding": F.window("ts", "6 hours", "1 hour"), "session": F.session_window("ts", "30 minutes")}[kind]
    return marked.groupBy(window.alias("w"), *([by] if by else [])).agg(F.count("*").alias("accesses"))


def dedupe(stream: DataFrame, key: str, delay: str = "1 day") -> DataFrame:
    """Each key once within the watermark."""
    return stream.withWatermark("ts", delay).dropDuplicatesWithinWatermark([key])


def enrich(stream: DataFrame, dim: DataFrame, on: str) -> DataFrame:
    """Stream joined with a table."""
    return stream.join(dim, on)


def matched(left: DataFrame, right: DataFrame, key: str, within: str = "1 hour") -> DataFrame:
    """Pairs of two streams' rows (left before right by at most ``within``) of one key."""
    a = left.withWatermark("ts", "2 hours").select(F.col(key).alias("lk"), F.col("ts").alias("lt"), F.col("event_id").alias("left_id"))
    b = right.withWatermark("ts", "2 hours").select(F.col(key).alias("rk"), F.col("ts").alias("rt"), F.col("event_id").alias("right_id"))
    return a.join(b, (F.col("lk") == F.col("rk")) & (F.col("rt") >= F.col("lt")) & (F.col("rt") <= F.col("lt") + F.expr(f"INTERVAL {within}"))).select(F.col("lk").alias(key), "left_id", "right_id")


def segment_sink(stream: DataFrame, path: str, a: float, length: int) -> DataFrame:
    """Each batch's pairs (record_id, slice) go to summaries of segments of ``length`` slices; gives the table of summaries.

    A batch number names its part, so a batch that runs twice replaces itself."""
    spark = stream.sparkSession

    def put(batch: DataFrame, number: int) -> None:
        seg = F.expr(f"slice div {length}")
        pairs = batch.select("record_id", "slice").distinct().withColumn("segment", seg).withColumn("seg_end", (seg + 1) * length - 1)
        summary = pairs.groupBy("segment", "record_id").agg(F.sum(smoothing.weight(a, F.col("seg_end"))).alias("partial"), F.max("seg_end").alias("seg_end"))
        summary.write.mode("overwrite").parquet(f"{path}/parts/batch={number}")

    stream.writeStream.foreachBatch(put).option("checkpointLocation", f"{path}/checkpoint").trigger(availableNow=True).start().awaitTermination()
    return spark.read.parquet(f"{path}/parts")


def merged_heat(summaries: DataFrame, a: float, end: int, begin: int) -> DataFrame:
    return parallel_forward.merge_segments(summaries, a, end, begin)
