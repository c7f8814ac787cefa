"""Reading and writing access logs."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _layout(log: DataFrame) -> dict:
    """How ``write_log`` stored the log: {} for any other frame."""
    field = next((f for f in log.schema.fields if f.name == "slice"), None)
    return field.metadata if field is not None and "slice_bucket" in log.columns else {}


def route(log: DataFrame, n: int, record: str = "record_id") -> DataFrame:
    """Adds ``stream_id``: the record's stream of n, by hash.  A log stored by n streams has it already, and its folders."""
    if "stream_id" in log.columns and _layout(log).get("streams") == n:
        return log
    return log.withColumn("stream_id", F.pmod(F.xxhash64(record), F.lit(n)).cast("int"))


def write_log(log: DataFrame, path: str, bucket_slices: int = 64, n_streams: int | None = None) -> None:
    """A log as Parquet in folders by bucket of slices (and by stream), newest slices first inside a file: a chunk of the
    backward scan then lists and reads its own folders only.  The layout is kept as metadata of the column ``slice``."""
    layout = {"bucket_slices": bucket_slices, "streams": n_streams or 0}
    log = log.withColumn("slice", F.col("slice").alias("slice", metadata=layout)).withColumn("slice_bucket", F.expr(f"slice div {bucket_slices}"))
    keys = ["slice_bucket"]
    if n_streams:
        log, keys = route(log, n_streams), ["stream_id", "slice_bucket"]
    log.repartition(*keys).sortWithinPartitions(*keys, F.desc("slice"), "record_id").write.mode("overwrite").partitionBy(*keys).parquet(path)


def read_log(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(path)


def slices(log: DataFrame, first: int, last: int, bucket_slices: int | None = None) -> DataFrame:
    """Rows of slices first..last; where the log has buckets, folders outside are never read."""
    bucket_slices = bucket_slices or _layout(log).get("bucket_slices")
    if bucket_slices:
        log = log.where(F.col("slice_bucket").between(first // bucket_slices, last // bucket_slices))
    return log.where(F.col("slice").between(first, last))


def encode_markers(accesses: DataFrame, per_file: int = 1000) -> DataFrame:
    """file_id, entries: record ids in access order, with null where a new slice begins; a file holds ``per_file`` whole slices
    and starts with the number of its first slice."""
    keyed = accesses.withColumn("file_id", F.expr(f"slice div {per_file}"))
    slices_ = keyed.groupBy("file_id", "slice").agg(F.transform(F.array_sort(F.collect_list(F.struct("seq", "record_id"))), lambda x: x["record_id"]).alias("ids"))
    per = slices_.groupBy("file_id").agg(F.array_sort(F.collect_list(F.struct("slice", "ids"))).alias("s"))
    first = F.element_at("s", 1)["slice"]
    gap = lambda a, i: F.when(i == 0, F.lit(0).cast("long")).otherwise(a["slice"] - F.element_at(F.col("s"), i)["slice"])
    body = F.flatten(F.transform("s", lambda x, i: F.concat(F.array_repeat(F.lit(None).cast("long"), gap(x, i).cast("int")), x["ids"])))
    return per.select("file_id", F.concat(F.array(first), body).alias("entries"))


def decode_markers(files: DataFrame) -> DataFrame:
    """file_id, place, record_id, slice of every access of a marker log; null entries move to the next slice."""
    marks = Window.partitionBy("file_id").orderBy("pos").rowsBetween(Window.unboundedPreceding, 0)
    flat = files.select("file_id", F.element_at("entries", 1).alias("first"), F.posexplode(F.slice("entries", 2, F.greatest(F.size("entries") - 1, F.lit(0)))).alias("pos", "record_id"))
    flat = flat.withColumn("slice", F.col("first") + F.sum(F.col("record_id").isNull().cast("long")).over(marks))
    return flat.where(F.col("record_id").isNotNull()).select("file_id", F.col("pos").alias("place"), "record_id", "slice")


def write_result(df: DataFrame, path: str, kind: str = "parquet", **options) -> None:
    """Parquet, ORC, JSON or CSV; "noop" runs the plan and writes nothing."""
    writer = df.write.mode("overwrite").format(kind).options(**options)
    writer.save() if kind == "noop" else writer.save(path)


def source(spark: SparkSession, kind: str, streaming: bool = False, **options) -> DataFrame:
    """Any source of Spark's (jdbc, kafka, parquet, ...) by its options."""
    reader = (spark.readStream if streaming else spark.read).format(kind).options(**options)
    return reader.load()
