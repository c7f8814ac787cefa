"""Queries of the relational, streaming and function surface on the given tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import sqlapi
from ..operators import clock, forward, hitrate, placement, relops, selection, smoothing
from ..session import shared_root
from ..sources import logio, workloads
from ..streaming import live
from . import sql as S
from .classify_queries import A, HOT_CUSTOMERS, events_log, sizes, uniform_log, zipf_log
from .registry import query

EVENT_HEAT = S.with_(S.EVENTS_LOG, S.heat())
PART_HEAT = S.with_(S.RAW, S.log(S.SLICE_PART, "raw"), S.heat())


def _t(spark, d, name):
    return logio.read_table(spark, d, name)


def part_heat(spark, d) -> DataFrame:
    return smoothing.heat(uniform_log(spark, d), A)


@query("SELECT 'part:' || CAST(l_partkey AS VARCHAR) AS record_key, l_quantity FROM lineitem WHERE l_shipdate >= TIMESTAMP '1995-01-01' AND l_shipdate < TIMESTAMP '1996-01-01' AND l_partkey BETWEEN 10 AND 60")
def scan_filter_project(spark, d):
    rows = relops.restrict(_t(spark, d, "lineitem"), "l_shipdate >= TIMESTAMP_NTZ '1995-01-01'", "l_shipdate < TIMESTAMP_NTZ '1996-01-01'", F.col("l_partkey").between(10, 60))
    return rows.select(F.concat_ws(":", F.lit("part"), F.col("l_partkey").cast("string")).alias("record_key"), "l_quantity")


def _enriched(spark, d, strategy):
    p = _t(spark, d, "part").select("p_partkey", "p_brand")
    return relops.enrich(part_heat(spark, d), p, "record_id", "p_partkey", strategy).groupBy("p_brand").agg(F.count("*").alias("parts"), F.round(F.sum("heat"), 8).alias("total_heat"))


JOIN_SQL = PART_HEAT + "SELECT p_brand, count(*) AS parts, round(sum(heat), 8) AS total_heat FROM heat JOIN part ON record_id = p_partkey GROUP BY 1"


@query(JOIN_SQL)
def join_broadcast(spark, d):
    return _enriched(spark, d, "broadcast")


@query(JOIN_SQL)
def join_merge(spark, d):
    return _enriched(spark, d, "merge")


@query(JOIN_SQL)
def join_shuffle_hash(spark, d):
    return _enriched(spark, d, "shuffle_hash")


@query(S.with_(HOT_CUSTOMERS, S.heat(), S.hot(S.K_CUSTOMER)) + "SELECT c_custkey, round(heat, 9) AS heat, rank FROM customer LEFT JOIN hot ON c_custkey = record_id")
def join_outer(spark, d):
    from .classify_queries import orders_log

    hot = selection.ranked(smoothing.heat(orders_log(spark, d), A), sizes(spark, d, "customer")[2])
    return relops.enrich(_t(spark, d, "customer").select("c_custkey"), hot, "c_custkey", "record_id", how="left").select("c_custkey", F.round("heat", 9).alias("heat"), "rank")


@query("""WITH b AS (SELECT event_id, user_id, ts, event_type FROM events), p AS (SELECT user_id, ts, max(event_id) AS purchase_id FROM b WHERE event_type = 'purchase' GROUP BY 1, 2)
  SELECT b.event_id, p.purchase_id FROM b ASOF LEFT JOIN p ON b.user_id = p.user_id AND b.ts >= p.ts""")
def join_asof(spark, d):
    e = _t(spark, d, "events").select("event_id", "user_id", "ts", "event_type")
    bought = e.where("event_type = 'purchase'").groupBy("user_id", "ts").agg(F.max("event_id").alias("purchase_id"))
    return relops.asof(e.select("event_id", "user_id", "ts"), bought, "user_id", "ts", "purchase_id").select("event_id", "purchase_id")


@query("SELECT o_orderkey, l_linenumber, l_partkey FROM orders JOIN lineitem ON o_orderkey = l_orderkey AND l_shipdate >= o_orderdate AND l_shipdate <= o_orderdate + INTERVAL 30 DAY")
def join_interval(spark, d):
    o, l = _t(spark, d, "orders"), _t(spark, d, "lineitem")
    return relops.interval(o, l, F.col("o_orderkey") == F.col("l_orderkey"), F.col("o_orderdate"), F.col("l_shipdate"), 30).select("o_orderkey", "l_linenumber", "l_partkey")


@query(S.with_(S.EVENTS, f"u AS (SELECT seq, {S.h32('1')} / 4294967296.0 AS u FROM raw)", "r AS (SELECT s_suppkey, (s_suppkey - 1) / n AS lo, s_suppkey / n AS hi FROM (SELECT s_suppkey, (SELECT count(*) FROM supplier)::DOUBLE AS n FROM supplier))") + "SELECT s_suppkey, count(*) AS n FROM u JOIN r ON u.u >= r.lo AND u.u < r.hi GROUP BY 1")
def join_range(spark, d):
    """A uniform number falls in one supplier's half-open range; ranges are dealt to buckets, so the join is on equality."""
    s = _t(spark, d, "supplier").select("s_suppkey")
    n = float(s.count())
    ranges = s.select("s_suppkey", ((F.col("s_suppkey") - 1) / n).alias("lo"), (F.col("s_suppkey") / n).alias("hi")).withColumn("bucket", F.explode(F.sequence(F.floor(F.col("lo") * 64), F.floor(F.col("hi") * 64))))
    u = workloads.events_trace(spark, d).select((workloads.hashed("1") / F.lit(4294967296.0)).alias("u")).withColumn("bucket", F.floor(F.col("u") * 64))
    return u.join(ranges, "bucket").where("u >= lo AND u < hi").groupBy("s_suppkey").agg(F.count("*").alias("n"))


@query(EVENT_HEAT + "SELECT k, c AS cut, count(*) FILTER (WHERE p <= k AND round(heat, 9) >= c) AS hot FROM (SELECT heat, row_number() OVER (ORDER BY round(heat, 12) DESC, record_id) AS p FROM heat), (VALUES (5), (15), (50)) a(k), (VALUES (0.01::DOUBLE), (0.05)) b(c) GROUP BY 1, 2")
def join_grid(spark, d):
    """Every setting of a small grid against the heats."""
    grid = spark.createDataFrame([(k, c) for k in (5, 15, 50) for c in (0.01, 0.05)], "k int, cut double")
    placed = smoothing.heat(events_log(spark, d), A).withColumn("p", F.row_number().over(Window.orderBy(*selection.official())))
    return placed.crossJoin(F.broadcast(grid)).groupBy("k", "cut").agg(F.count_if((F.col("p") <= F.col("k")) & (F.round("heat", 9) >= F.col("cut"))).alias("hot"))


@query("SELECT user_id, count(*) AS n, round(sum(value), 4) AS total, round(avg(value), 6) AS mean, round(stddev(value), 6) AS deviation, round(min(value), 6) AS least, round(max(value), 6) AS most FROM events GROUP BY 1")
def agg_profile(spark, d):
    return relops.profile(_t(spark, d, "events"), "user_id", "value")


@query("""SELECT user_id, arg_max(event_type, event_id) AS newest, arg_min(event_type, event_id) AS oldest, count(*) FILTER (WHERE event_type = 'error') AS errors,
  bool_or(event_type = 'purchase') AS bought, array_to_string(list_sort(list_distinct(list(event_type))), ',') AS kinds FROM events GROUP BY 1""")
def agg_last_access(spark, d):
    return relops.last_access(_t(spark, d, "events"), "user_id", "ts", "event_type", "event_id")


@query("SELECT event_id // 10 AS slice, count(DISTINCT user_id) AS users FROM events GROUP BY 1")
def agg_distinct(spark, d):
    return clock.assign_slices(workloads.events_trace(spark, d), 10).groupBy("slice").agg(F.countDistinct("record_id").alias("users"))


@query()
def agg_approx(spark, d):
    heats = part_heat(spark, d)
    return heats.agg(F.approx_count_distinct("record_id").alias("records"), F.percentile_approx("heat", 0.9).alias("p90"), F.hll_sketch_estimate(F.hll_sketch_agg("record_id")).alias("by_sketch"))


def _brand_heat(spark, d):
    return relops.enrich(part_heat(spark, d), _t(spark, d, "part").select("p_partkey", "p_brand", "p_type"), "record_id", "p_partkey")


def _cube_sql(kind: str) -> str:
    return PART_HEAT + f"SELECT p_brand, p_type, grouping(p_brand) * 2 + grouping(p_type) AS level, count(*) AS records, round(sum(heat), 8) AS total_heat FROM heat JOIN part ON record_id = p_partkey GROUP BY {kind}(p_brand, p_type)"


@query(_cube_sql("CUBE"))
def agg_cube(spark, d):
    return relops.heat_cube(_brand_heat(spark, d), ["p_brand", "p_type"], "heat")


@query(_cube_sql("ROLLUP"))
def agg_rollup(spark, d):
    return relops.heat_cube(_brand_heat(spark, d), ["p_brand", "p_type"], "heat", "rollup")


@query("""SELECT r_name, n_name, c_mktsegment, count(*) AS customers FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey
  GROUP BY GROUPING SETS ((r_name), (r_name, n_name), (c_mktsegment), ())""")
def agg_grouping_sets(spark, d):
    for t in ("customer", "nation", "region"):
        _t(spark, d, t).createOrReplaceTempView(t)
    return spark.sql("""SELECT r_name, n_name, c_mktsegment, count(*) AS customers FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey
      GROUP BY GROUPING SETS ((r_name), (r_name, n_name), (c_mktsegment), ())""")


KINDS = ("click", "error", "purchase", "signup", "view")


@query("SELECT strftime(ts, '%Y-%m-%d') AS row, " + ", ".join(f"count(*) FILTER (WHERE event_type = '{k}') AS {k}" for k in KINDS) + " FROM events GROUP BY 1")
def agg_pivot(spark, d):
    return relops.pivot_heat(_t(spark, d, "events"), F.date_format("ts", "yyyy-MM-dd"), "event_type", list(KINDS))


@query("SELECT event_type, what, n FROM (SELECT event_type, count(*) AS events, count(DISTINCT user_id) AS users FROM events GROUP BY 1) UNPIVOT (n FOR what IN (events, users))")
def agg_unpivot(spark, d):
    wide = _t(spark, d, "events").groupBy("event_type").agg(F.count("*").alias("events"), F.countDistinct("user_id").alias("users"))
    return relops.unpivot(wide, ["event_type"], ["events", "users"], "what", "n")


@query(PART_HEAT + """SELECT p_brand, record_id, row_number() OVER b AS row_number, rank() OVER t AS rank, dense_rank() OVER t AS dense_rank, ntile(10) OVER b AS decile, round(percent_rank() OVER t, 9) AS percent_rank, round(cume_dist() OVER t, 9) AS cume_dist
  FROM heat JOIN part ON record_id = p_partkey WINDOW b AS (PARTITION BY p_brand ORDER BY round(heat, 12) DESC, record_id), t AS (PARTITION BY p_brand ORDER BY round(heat, 12) DESC)""")
def window_ranks(spark, d):
    return selection.rank_heat(_brand_heat(spark, d), "p_brand")


@query(S.with_(S.RAW) + """SELECT seq, record_id, seq - lag(seq) OVER w AS since, lead(seq) OVER w - seq AS until, min(seq) OVER (PARTITION BY record_id) AS first_seq,
  nth_value(seq, 2) OVER (PARTITION BY record_id ORDER BY seq ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS second_seq, max(seq) OVER (PARTITION BY record_id) AS last_seq FROM raw WINDOW w AS (PARTITION BY record_id ORDER BY seq)""")
def window_gaps(spark, d):
    return relops.access_gaps(workloads.raw_trace(spark, d))


@query("""SELECT user_id, event_id, CAST(sum(h) OVER (PARTITION BY user_id ORDER BY event_id ROWS UNBOUNDED PRECEDING) AS BIGINT) AS running, round(avg(h) OVER (PARTITION BY user_id ORDER BY event_id ROWS 99 PRECEDING), 9) AS moving
  FROM (SELECT user_id, event_id, CASE WHEN event_type = 'purchase' THEN 1 ELSE 0 END AS h FROM events)""")
def window_moving_rate(spark, d):
    return relops.moving_rate(_t(spark, d, "events"), "user_id", "event_id", F.col("event_type") == "purchase", 100)


@query("SELECT user_id, event_id, count(*) OVER (PARTITION BY user_id ORDER BY CAST(floor(epoch(ts)) AS BIGINT) RANGE BETWEEN 86400 PRECEDING AND CURRENT ROW) AS in_day FROM events")
def window_range(spark, d):
    return relops.per_day(_t(spark, d, "events"), "user_id", "ts")


@query(EVENT_HEAT + "SELECT record_id, round(heat, 9) AS heat FROM heat ORDER BY round(heat, 12) DESC, record_id LIMIT 10 OFFSET 5")
def sort_limit_offset(spark, d):
    return smoothing.heat(events_log(spark, d), A).orderBy(*selection.official()).offset(5).limit(10).select("record_id", F.round("heat", 9).alias("heat"))


@query(PART_HEAT + "SELECT p_brand, record_id, rank FROM (SELECT p_brand, record_id, row_number() OVER (PARTITION BY p_brand ORDER BY round(heat, 12) DESC, record_id) AS rank FROM heat JOIN part ON record_id = p_partkey) WHERE rank <= 3")
def top_k_per_brand(spark, d):
    return selection.top_k_per_group(_brand_heat(spark, d), "p_brand", 3).select("p_brand", "record_id", "rank")


@query("""SELECT lower(regexp_extract(url, '^[a-z]+://([^/?#]+)', 1)) AS host, count(*) AS n, max(length(url)) AS longest, count(*) FILTER (WHERE url LIKE '%.html%') AS html, max(len(string_split(url, '/'))) AS parts FROM pages GROUP BY 1""")
def scalar_text_keys(spark, d):
    return relops.text_keys(_t(spark, d, "pages"))


@query("SELECT strftime(o_orderdate, '%Y-%m') AS month, count(*) AS n, min(date_diff('day', DATE '1990-01-01', CAST(o_orderdate AS DATE))) AS first_day, CAST(sum(dayofweek(o_orderdate) + 1) AS BIGINT) AS weekdays FROM orders GROUP BY 1")
def scalar_calendar(spark, d):
    return relops.calendar(_t(spark, d, "orders"), "o_orderdate")


@query("SELECT event_id AS seq, CAST(props->>'$.k' AS BIGINT) AS record_id, CAST(props->>'$.k' AS BIGINT) AS parsed FROM events")
def scalar_json_key(spark, d):
    return relops.json_key(_t(spark, d, "events"))


@query(EVENT_HEAT + "SELECT record_id, CASE WHEN round(heat, 9) >= 0.06 THEN 'hot' WHEN round(heat, 9) >= 0.03 THEN 'lukewarm' ELSE 'cold' END AS band, CASE WHEN round(heat, 9) >= 0.06 THEN 'hot' WHEN round(heat, 9) >= 0.03 THEN 'lukewarm' ELSE '-' END AS kept_as FROM heat")
def scalar_bands(spark, d):
    return relops.bands(smoothing.heat(events_log(spark, d), A), 0.06, 0.03)


@query("SELECT user_id, CAST(list_sum(list_transform(list_sort(list_distinct(list(event_id // 10))), lambda x: x % 7)) AS BIGINT) AS folded, len(list_filter(list(event_type), lambda x: x = 'click')) AS clicks, len(list_distinct(list(event_id // 10))) AS slices FROM events GROUP BY 1")
def scalar_arrays(spark, d):
    per = _t(spark, d, "events").groupBy("user_id").agg(F.array_sort(F.collect_set(F.expr("event_id div 10"))).alias("s"), F.collect_list("event_type").alias("k"))
    return per.select("user_id", F.aggregate("s", F.lit(0).cast("long"), lambda acc, x: acc + x % 7).alias("folded"), F.size(F.filter("k", lambda x: x == "click")).alias("clicks"), F.size("s").alias("slices"))


@query("SELECT vec_id, len(embedding) AS dims, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE)), 3) AS norm FROM embeddings")
def scalar_vectors(spark, d):
    square = F.aggregate("embedding", F.lit(0.0), lambda acc, x: acc + x.cast("double") * x.cast("double"))
    return _t(spark, d, "embeddings").select("vec_id", F.size("embedding").alias("dims"), F.round(square, 3).alias("norm"))


@query(PART_HEAT + "SELECT record_id, p_brand FROM heat h JOIN part p ON record_id = p_partkey WHERE round(heat, 9) > (SELECT round(avg(heat), 9) FROM heat JOIN part q ON record_id = q.p_partkey WHERE q.p_brand = p.p_brand)")
def subquery_above_mean(spark, d):
    return relops.above_group_mean(_brand_heat(spark, d), "p_brand")


@query(EVENT_HEAT + "SELECT DISTINCT source FROM documents d WHERE EXISTS (SELECT 1 FROM documents e WHERE e.source = d.source AND e.n_chars > 5000)")
def subquery_exists(spark, d):
    _t(spark, d, "documents").select("doc_id", "source", "n_chars").createOrReplaceTempView("documents_slim")
    return spark.sql("SELECT DISTINCT source FROM documents_slim d WHERE EXISTS (SELECT 1 FROM documents_slim e WHERE e.source = d.source AND e.n_chars > 5000)")


@query("SELECT source AS record_id, count(*) AS n, CAST(sum(n_chars) AS BIGINT) AS chars FROM documents GROUP BY 1")
def coarse_records(spark, d):
    return _t(spark, d, "documents").groupBy(F.col("source").alias("record_id")).agg(F.count("*").alias("n"), F.sum("n_chars").alias("chars"))


@query(S.with_(UNIFORM := S.RAW + ",\n" + S.log(20, "raw"), S.heat(), S.hot(20)) + "SELECT record_id, round(heat, 9) AS heat, rank FROM hot")
def sql_surface(spark, d):
    sqlapi.register(spark, d)
    return sqlapi.hot_records(spark, "access_log", 20, A).select("record_id", F.round("heat", 9).alias("heat"), "rank")


@query(S.with_(S.EVENTS_LOG) + "SELECT record_id, slice FROM log")
def udtf_presence(spark, d):
    spark.udtf.register("presence_rows", sqlapi.PresenceRows)
    events_log(spark, d).groupBy("record_id").agg(F.collect_list("slice").alias("s")).createOrReplaceTempView("packed_slices")
    return spark.sql("SELECT p.record_id, p.slice FROM packed_slices, LATERAL presence_rows(record_id, s) p")


@query(S.with_(S.EVENTS_LOG, S.heat(e0=0.0)) + "SELECT record_id, round(heat, 9) AS heat FROM heat")
def udaf_heat(spark, d):
    log = events_log(spark, d)
    end = clock.extent(log)[1]
    return log.groupBy("record_id").agg(sqlapi.heat_udaf("slice", F.lit(A), F.lit(end).cast("long")).alias("heat")).withColumn("heat", F.round("heat", 9))


@query(f"SELECT i AS age, round(pow(1 - {A}, i), 9) AS weight FROM range(0, 200) t(i)")
def udf_decay(spark, d):
    return spark.range(200).select(F.col("id").alias("age"), F.round(sqlapi.decay(F.col("id").cast("double"), F.lit(A)), 9).alias("weight"))


MARKERS = "SELECT event_id AS seq, user_id AS record_id, event_id // 10 AS slice FROM events"


@query(f"SELECT record_id, slice, count(*) AS n FROM ({MARKERS}) GROUP BY 1, 2")
def marker_roundtrip(spark, d):
    acc = clock.assign_slices(workloads.events_trace(spark, d), 10)
    return logio.decode_markers(logio.encode_markers(acc, 100)).groupBy("record_id", "slice").agg(F.count("*").alias("n"))


@query(f"SELECT slice, count(*) AS n, count(DISTINCT record_id) AS records FROM ({MARKERS}) WHERE slice BETWEEN 20 AND 60 GROUP BY 1")
def log_write_read(spark, d):
    """A log written by slice buckets and streams, and a pruned read of some slices."""
    path = live.fresh(spark, "log")
    logio.write_log(clock.assign_slices(workloads.events_trace(spark, d), 10).select("record_id", "slice"), path, 16, 4)
    return logio.slices(logio.read_log(spark, path), 20, 60, 16).groupBy("slice").agg(F.count("*").alias("n"), F.countDistinct("record_id").alias("records"))


@query("SELECT kind, count(*) AS n FROM events, (VALUES ('parquet'), ('orc'), ('json'), ('csv')) v(kind) GROUP BY 1")
def sink_formats(spark, d):
    e, out = _t(spark, d, "events").select("event_id", "user_id", "value"), None
    for kind in ("parquet", "orc", "json", "csv"):
        path = live.fresh(spark, kind)
        logio.write_result(e, path, kind)
        one = spark.read.format(kind).schema(e.schema).load(path).agg(F.lit(kind).alias("kind"), F.count("*").alias("n"))
        out = one if out is None else out.unionAll(one)
    return out


@query(f"SELECT conv_id AS record_id, count(*) AS n FROM conversations WHERE {S.h32('3', 'conv_id')} % 1000000 < 100000 GROUP BY 1")
def sample_conversations(spark, d):
    return _t(spark, d, "conversations").where(workloads.coin("3", 0.1, "conv_id")).groupBy(F.col("conv_id").alias("record_id")).agg(F.count("*").alias("n"))


@query()
def table_sample(spark, d):
    return _t(spark, d, "conversations").sample(0.1, seed=7).groupBy("role").agg(F.count("*").alias("n"))


@query("SELECT strftime(date_trunc('day', ts), '%Y-%m-%d') AS day, count(*) AS accesses FROM events GROUP BY 1")
def stream_tumbling(spark, d):
    out = live.drain(live.windowed(live.events_stream(spark, d), "tumbling"), live.fresh(spark, "tumbling"), "complete")
    return out.select(F.date_format("w.start", "yyyy-MM-dd").alias("day"), "accesses")


@query("SELECT h AS hour, count(*) AS accesses FROM (SELECT unnest(generate_series(CAST(epoch(ts) AS BIGINT) // 3600 - 5, CAST(floor(epoch(ts)) AS BIGINT) // 3600)) AS h FROM (SELECT date_trunc('second', ts) AS ts FROM events)) GROUP BY 1")
def stream_sliding(spark, d):
    out = live.drain(live.windowed(live.events_stream(spark, d), "sliding"), live.fresh(spark, "sliding"), "complete")
    return out.select(F.expr("unix_seconds(w.start) div 3600").alias("hour"), "accesses")


@query("""WITH s AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER w < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
  n AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM s) SELECT user_id, accesses, count(*) AS sessions FROM (SELECT user_id, k, count(*) AS accesses FROM n GROUP BY 1, 2) GROUP BY 1, 2""")
def stream_sessions(spark, d):
    out = live.drain(live.windowed(live.events_stream(spark, d), "session", by="user_id"), live.fresh(spark, "session"), "complete")
    return out.groupBy("user_id", "accesses").agg(F.count("*").alias("sessions"))


@query(S.with_(S.EVENTS_LOG, S.heat()) + "SELECT record_id, round(heat, 9) AS heat FROM heat")
def stream_live_heat(spark, d):
    """Inline estimation: states per record kept by the stream equal the batch heats."""
    stream = live.events_stream(spark, d).select(F.col("user_id").alias("record_id"), F.expr("event_id div 10").alias("slice"))
    out = live.drain(live.live_heat(stream, A), live.fresh(spark, "live"), "update")
    newest = out.groupBy("record_id").agg(F.max_by(F.struct("last_slice", "heat"), "batch").alias("s")).select("record_id", "s.*")
    begin, end = clock.extent(events_log(spark, d))
    return live.heat_at(newest, A, end, begin).withColumn("heat", F.round("heat", 9))


@query(S.with_(S.EVENTS_LOG, S.heat()) + "SELECT record_id, round(heat, 9) AS heat FROM heat")
def stream_segments(spark, d):
    stream = live.events_stream(spark, d).select(F.col("user_id").alias("record_id"), F.expr("event_id div 10").alias("slice"))
    summaries = live.segment_sink(stream, live.fresh(spark, "segments"), A, 100)
    begin, end = clock.extent(events_log(spark, d))
    return live.merged_heat(summaries, A, end, begin).withColumn("heat", F.round("heat", 9))


@query("SELECT user_id, count(*) AS n FROM events GROUP BY 1")
def stream_dedupe(spark, d):
    """Every event sent twice counts once."""
    stream = live.events_stream(spark, d)
    twice = stream.select("*", F.explode(F.array(F.lit(1), F.lit(2))).alias("copy"))
    return live.drain(live.dedupe(twice, "event_id"), live.fresh(spark, "dedupe")).groupBy("user_id").agg(F.count("*").alias("n"))


@query("SELECT c_mktsegment, count(*) AS n FROM events JOIN customer ON user_id = c_custkey GROUP BY 1")
def stream_enrich(spark, d):
    dim = _t(spark, d, "customer").select(F.col("c_custkey").alias("user_id"), "c_mktsegment")
    return live.drain(live.enrich(live.events_stream(spark, d), dim, "user_id").select("event_id", "c_mktsegment"), live.fresh(spark, "enrich")).groupBy("c_mktsegment").agg(F.count("*").alias("n"))


@query("SELECT a.user_id, a.event_id AS left_id, b.event_id AS right_id FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")
def stream_join(spark, d):
    stream = live.events_stream(spark, d)
    other = live.events_stream(spark, d)
    return live.drain(live.matched(stream.where("event_type = 'click'"), other.where("event_type = 'purchase'"), "user_id"), live.fresh(spark, "matched"))


@query(S.with_(S.EVENTS_LOG, S.heat(), S.hot(15)) + "SELECT record_id FROM hot")
def stream_log_sink(spark, d):
    """A log written by a stream, classified backward."""
    from ..operators import backward

    path = live.fresh(spark, "logged")
    live.log_sink(live.events_stream(spark, d).select(F.col("user_id").alias("record_id"), F.col("event_id").alias("seq")), path, 10).awaitTermination()
    live.compact(spark, path, f"{path}/compact")
    return backward.classify(logio.read_log(spark, f"{path}/compact").select("record_id", "slice"), 15, A).hot.select("record_id")


@query(S.with_(S.ZIPF_LOG, S.heat()) + "SELECT tier, count(*) AS parts FROM (SELECT CASE WHEN p_partkey IN (SELECT record_id FROM (SELECT record_id, row_number() OVER (ORDER BY round(heat, 12) DESC, record_id) AS p FROM heat) WHERE p <= " + S.K_PART + ") THEN 'hot' ELSE 'cold' END AS tier FROM part) GROUP BY 1")
def placement_tiers(spark, d):
    path = live.fresh(spark, "tiers")
    placement.write_tiers(_t(spark, d, "part"), forward.classify(zipf_log(spark, d), sizes(spark, d)[2], A).hot, "p_partkey", path)
    return spark.read.parquet(path).groupBy("tier").agg(F.count("*").alias("parts"))
