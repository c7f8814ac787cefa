"""Access logs over the given tables.

A hash of seed and access ordinal gives each access its uniform number, so a workload is a projection: no generator
state, any number of tasks, the same rows in any engine with md5."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..operators.clock import with_sequence
from ..session import shared_root, unstage
from .logio import read_table

_traces: dict[tuple, str] = {}
ORDER = ["l_shipdate", "l_orderkey", "l_linenumber", "l_partkey"]


def hashed(seed: str, col: str | Column = "seq") -> Column:
    """32 bits of md5(seed:value), as a whole number."""
    col = F.col(col) if isinstance(col, str) else col
    return F.conv(F.substring(F.md5(F.concat(F.lit(f"{seed}:"), col.cast("string"))), 1, 8), 16, 10).cast("long")


def coin(seed: str, rate: float, col: str | Column = "seq") -> Column:
    return F.pmod(hashed(seed, col), F.lit(1_000_000)) < int(rate * 1_000_000)


def raw_trace(spark: SparkSession, sf_dir: str) -> DataFrame:
    """seq, txn_id, record_id, supplier, ts: every line item is an access to its part, ordered by ship date.  Numbered once a
    session and folder, and kept in the shared folder."""
    key = (spark.sparkContext.applicationId, sf_dir)
    if key not in _traces:
        items = read_table(spark, sf_dir, "lineitem").select(*ORDER, "l_suppkey", "l_extendedprice")
        path = f"{shared_root(spark)}/trace-{abs(hash(key))}"
        numbered = with_sequence(items, [*ORDER, "l_suppkey", "l_extendedprice"])
        numbered.drop("l_linenumber", "l_extendedprice").write.mode("overwrite").parquet(path)
        unstage(numbered)
        _traces[key] = path
    t = spark.read.parquet(_traces[key])
    return t.select("seq", F.col("l_orderkey").alias("txn_id"), F.col("l_partkey").alias("record_id"), F.col("l_suppkey").alias("supplier_id"), F.col("l_shipdate").alias("ts"))


def universe(spark: SparkSession, sf_dir: str, name: str = "part") -> int:
    return read_table(spark, sf_dir, name).count()


def zipf_rank(n: int, seed: str = "1") -> Column:
    """A rank 1..n whose probability falls like 1 / rank: the log-uniform closed form."""
    return F.floor(F.exp(hashed(seed) / F.lit(4294967296.0) * F.lit(math.log(n + 1)))).cast("long")


def zipf(raw: DataFrame, n: int, seed: str = "1") -> DataFrame:
    return raw.withColumn("record_id", zipf_rank(n, seed))


def zipf_exact(raw: DataFrame, ids: DataFrame, id_col: str, s: float = 1.0, seed: str = "1", buckets: int = 1024) -> DataFrame:
    """Zipf with any exponent by the inverse of the cumulative weights: u falls in one half-open range per record.

    The ranges are cut at bucket edges, so the join is an equality on the bucket and a check of the range."""
    n = ids.count()
    ranked = with_sequence(ids.select(F.col(id_col).alias("record_id")), ["record_id"]).withColumn("rank", F.col("seq") + 1)
    weights = ranked.withColumn("w", F.pow(F.col("rank").cast("double"), F.lit(-s))).withColumn("block", F.expr("seq div 65536"))
    # prefix sums in two levels: blocks of ranks, and ranks inside a block
    blocks = weights.groupBy("block").agg(F.sum("w").alias("bw")).withColumn("before", F.coalesce(F.sum("bw").over(Window.orderBy("block").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0.0)))
    total = blocks.agg(F.sum("bw")).first()[0]
    weights = weights.join(F.broadcast(blocks.select("block", "before")), "block")  # a row for 65,536 records
    upto = (F.col("before") + F.sum("w").over(Window.partitionBy("block").orderBy("rank"))) / total
    ranges = weights.select("record_id", (upto - F.col("w") / total).alias("lo"), F.when(F.col("rank") == n, 1.0).otherwise(upto).alias("hi"))
    ranges = ranges.withColumn("bucket", F.explode(F.sequence(F.floor(F.col("lo") * buckets), F.least(F.floor(F.col("hi") * buckets), F.lit(buckets - 1)))))
    u = raw.drop("record_id").withColumn("u", hashed(seed) / F.lit(4294967296.0)).withColumn("bucket", F.floor(F.col("u") * buckets))
    return u.join(ranges, "bucket").where((F.col("u") >= F.col("lo")) & (F.col("u") < F.col("hi"))).drop("bucket", "lo", "hi", "u")


def nonuniform_id(n: int, a: int = 127, shift: int = 4, seeds: tuple[str, str] = ("1", "2")) -> Column:
    """The public non-uniform form: bits of a small random number are or-ed into a uniform one."""
    return F.pmod(F.pmod(hashed(seeds[0]), F.lit(n)).bitwiseOR(F.shiftleft(F.pmod(hashed(seeds[1]), F.lit(a + 1)), shift)), F.lit(n))


def nonuniform(raw: DataFrame, n: int, a: int = 127, shift: int = 4) -> DataFrame:
    return raw.withColumn("record_id", nonuniform_id(n, a, shift))


def drifting(raw: DataFrame, n: int, every: int, stride: int = 7919, seed: str = "1") -> DataFrame:
    """Zipf whose ranks move to other records after every ``every`` accesses."""
    return raw.withColumn("record_id", F.pmod(zipf_rank(n, seed) * stride + F.expr(f"seq div {every}") * 31, F.lit(n)))


def lifecycle(spark: SparkSession, sf_dir: str) -> DataFrame:
    """order accesses: one at the order, one at each shipment, a later read for a tenth of the orders; ts, txn_id, record_id."""
    orders, items = read_table(spark, sf_dir, "orders"), read_table(spark, sf_dir, "lineitem")
    placed = orders.select(F.col("o_orderdate").alias("ts"), F.col("o_orderkey").alias("record_id"), F.lit(0).alias("kind"))
    shipped = items.select(F.col("l_shipdate").alias("ts"), F.col("l_orderkey").alias("record_id"), F.lit(1).alias("kind"))
    later = shipped.groupBy("record_id").agg((F.max("ts") + F.expr("INTERVAL 30 DAYS")).alias("ts")).where(coin("5", 0.1, "record_id")).select("ts", "record_id", F.lit(2).alias("kind"))
    return placed.unionByName(shipped).unionByName(later)


def multi_table(raw: DataFrame) -> DataFrame:
    """A log over two tables: record_id is a struct of table name and key."""
    one = lambda name, key: raw.select("seq", F.struct(F.lit(name).alias("tbl"), F.col(key).alias("key")).alias("record_id"))
    return one("part", "record_id").unionAll(one("supplier", "supplier_id")).unionAll(one("orders", "txn_id"))


def events_trace(spark: SparkSession, sf_dir: str) -> DataFrame:
    """seq, txn_id, record_id, ts of the events: a user is a record, event ids are dense and in order of time."""
    return read_table(spark, sf_dir, "events").select(F.col("event_id").alias("seq"), F.col("event_id").alias("txn_id"), F.col("user_id").alias("record_id"), F.col("ts").cast("timestamp").alias("ts"))


def synthetic(spark: SparkSession, accesses: int, n: int, seed: str = "1") -> DataFrame:
    """A Zipf trace of any length without an input table."""
    return spark.range(accesses).select(F.col("id").alias("seq"), F.col("id").alias("txn_id")).withColumn("record_id", zipf_rank(n, seed))
