"""Queries of the baselines, the measures and the experiment workloads."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import economics, theory
from ..operators import backward, baselines, caches, clock, diagnostics, footprint, forward, hitrate, parallel_backward, sampling, selection, smoothing
from ..session import staged
from ..sources import workloads
from . import sql as S
from .classify_queries import A, HOT_ZIPF, events_log, nonuniform_raw, sizes, stored, zipf_log, zipf_raw
from .registry import query

Z = S.with_(S.zipf())
PER = "per AS (SELECT record_id, seq, row_number() OVER (PARTITION BY record_id ORDER BY seq DESC) AS p FROM z)"


def lru_sql(k: int, mode: str, name: str = "r") -> str:
    near = "max(seq) FILTER (WHERE p = 1)" if mode == "gap" else "(SELECT max(seq) FROM z)"
    return f"""{PER}, d AS (SELECT record_id, {near} - max(seq) FILTER (WHERE p = {k}) AS distance, max(seq) AS last FROM per GROUP BY 1),
  {name} AS (SELECT record_id, distance, last, row_number() OVER (ORDER BY distance ASC NULLS LAST, last DESC, record_id) AS rank FROM d)"""


@query(S.with_(S.zipf(), lru_sql(2, "gap")) + "SELECT * FROM r")
def lru2_gap_rank(spark, d):
    return baselines.lru_k_rank(zipf_raw(spark, d), 2, "gap")


@query(S.with_(S.zipf(), lru_sql(2, "backward")) + "SELECT * FROM r")
def lru2_backward_rank(spark, d):
    return baselines.lru_k_rank(zipf_raw(spark, d), 2, "backward")


@query(S.with_(S.zipf(), lru_sql(3, "backward")) + "SELECT * FROM r")
def lruk3_backward_rank(spark, d):
    return baselines.lru_k_rank(zipf_raw(spark, d), 3, "backward")


@query(Z + "SELECT record_id, count(*) AS n FROM z WHERE seq > (SELECT max(seq) FROM z) - 10000 GROUP BY 1")
def lfu_rank(spark, d):
    return baselines.lfu(zipf_raw(spark, d), 10_000)


PERFECT = f"n AS (SELECT record_id, count(*) AS n FROM z GROUP BY 1), best AS (SELECT * FROM n ORDER BY n DESC, record_id LIMIT {S.K_PART})"


@query(S.with_(S.zipf(), PERFECT) + "SELECT * FROM best")
def perfect_rank(spark, d):
    return baselines.perfect(zipf_raw(spark, d), sizes(spark, d)[2])


@query(Z + f"SELECT record_id FROM (SELECT DISTINCT record_id FROM z) ORDER BY {S.h32('9', 'record_id')}, record_id LIMIT {S.K_PART}")
def random_rank(spark, d):
    return baselines.random_k(zipf_raw(spark, d), sizes(spark, d)[2])


STACK = S.with_(S.EVENTS, "l AS (SELECT seq, record_id, lag(seq) OVER w AS prev, lead(seq) OVER w AS nxt FROM raw WINDOW w AS (PARTITION BY record_id ORDER BY seq))") + """
  SELECT x.seq, x.record_id, CASE WHEN x.prev IS NULL THEN NULL ELSE count(y.seq) + 1 END AS distance
  FROM l x LEFT JOIN l y ON y.seq > x.prev AND y.seq < x.seq AND (y.nxt IS NULL OR y.nxt >= x.seq) GROUP BY x.seq, x.record_id, x.prev"""


@query(STACK)
def lru_stack_distance(spark, d):
    return caches.lru_stack_distance(workloads.events_trace(spark, d))


@query(STACK)
def lru_stack_distance_tree(spark, d):
    return caches.stack_distance_sharded(workloads.events_trace(spark, d))


@query("WITH s AS (" + STACK + ") SELECT k, count(*) FILTER (WHERE distance <= k) AS hits FROM s, (VALUES (1), (2), (5), (10), (50), (100)) v(k) GROUP BY k")
def lru_hits_all_sizes(spark, d):
    """Hits of an LRU cache at several sizes from one pass of stack distances."""
    found = caches.stack_distance_sharded(workloads.events_trace(spark, d))
    ks = (1, 2, 5, 10, 50, 100)
    row = found.agg(*(F.count_if(F.col("distance") <= k).alias(f"k{k}") for k in ks))
    return row.select(F.inline(F.array(*(F.struct(F.lit(k).alias("k"), F.col(f"k{k}").alias("hits")) for k in ks))))


def _caches(spark, d, policies, rates=(1.0,)):
    n = sizes(spark, d)[0]
    return hitrate.of_trace(caches.simulate(zipf_raw(spark, d), policies, [max(1, n // 100), n // 10, 3 * n // 10], rates)).select("policy", "capacity", "rate", "accesses", "hits", "hit_rate")


@query()
def cache_lru(spark, d):
    return _caches(spark, d, ["lru", "mru"])


@query()
def cache_lru2(spark, d):
    return _caches(spark, d, ["lru2", "lru3"])


@query()
def cache_arc(spark, d):
    return _caches(spark, d, ["arc"])


@query()
def cache_sampled_upkeep(spark, d):
    return _caches(spark, d, ["lru", "lru2", "arc"], (1.0, 0.1))


def _rate_sql(hot: str) -> str:
    return f"SELECT count(*) AS accesses, count(*) FILTER (WHERE record_id IN (SELECT record_id FROM {hot})) AS hits, round(count(*) FILTER (WHERE record_id IN (SELECT record_id FROM {hot})) / count(*), 9) AS hit_rate FROM z"


@query(HOT_ZIPF + _rate_sql("hot"))
def hitrate_es(spark, d):
    return hitrate.of_set(zipf_raw(spark, d), forward.classify(zipf_log(spark, d), sizes(spark, d)[2], A).hot)


@query(S.with_(S.zipf(), PERFECT) + _rate_sql("best"))
def hitrate_perfect(spark, d):
    return hitrate.of_set(zipf_raw(spark, d), baselines.perfect(zipf_raw(spark, d), sizes(spark, d)[2]))


@query(S.with_(S.zipf(), lru_sql(2, "backward"), f"hot AS (SELECT * FROM r WHERE rank <= {S.K_PART})") + _rate_sql("hot"))
def hitrate_lru2(spark, d):
    return hitrate.of_set(zipf_raw(spark, d), baselines.lru_k_hot(zipf_raw(spark, d), sizes(spark, d)[2]))


@query(S.with_(S.zipf(), lru_sql(2, "gap"), f"hot AS (SELECT * FROM r WHERE rank <= {S.K_PART})") + _rate_sql("hot"))
def hitrate_lru2_gap(spark, d):
    return hitrate.of_set(zipf_raw(spark, d), baselines.lru_k_hot(zipf_raw(spark, d), sizes(spark, d)[2], mode="gap"))


SHARES = (0.001, 0.01, 0.05, 0.1, 0.2, 0.4, 0.6, 0.8)
LOSS_DECAYS = (0.05, 0.001)


def _loss_sql(n: str, log: str) -> str:
    rank = lambda i, a: f"{S.heat(a, name=f'h{i}')}, e{i} AS (SELECT record_id, row_number() OVER (ORDER BY round(heat, 12) DESC, record_id) AS p FROM h{i})"
    parts = [log, "n AS (SELECT record_id, count(*) AS n FROM z GROUP BY 1)", "pf AS (SELECT record_id, row_number() OVER (ORDER BY n DESC, record_id) AS p FROM n)", lru_sql(2, "backward", "lr"), *(rank(i, a) for i, a in enumerate(LOSS_DECAYS))]
    parts.append(f"ks AS (SELECT DISTINCT greatest(1, CAST(floor({n} * s) AS BIGINT)) AS k FROM (VALUES {', '.join(f'({s}::DOUBLE)' for s in SHARES)}) v(s))")
    hit = lambda t, p: f"(SELECT sum(n) FROM n JOIN {t} USING (record_id) WHERE {t}.{p} <= ks.k)"
    methods = [("lru2", hit("lr", "rank"))] + [(f"es_{a}", hit(f"e{i}", "p")) for i, a in enumerate(LOSS_DECAYS)]
    total = "(SELECT count(*) FROM z)"
    return S.with_(*parts) + " UNION ALL ".join(f"SELECT '{m}' AS method, k, round({hit('pf', 'p')} / {total}, 9) AS perfect, round({h} / {total}, 9) AS hit_rate, round(round({hit('pf', 'p')} / {total}, 9) - round({h} / {total}, 9), 9) AS loss FROM ks" for m, h in methods)


def _losses(spark, raw: DataFrame, n: int, size: int) -> DataFrame:
    ks = sorted({max(1, int(n * s)) for s in SHARES})
    log = clock.assign_slices(raw, size).select("record_id", "slice")
    counts = baselines.counts(raw)
    perfect = hitrate.curve(counts.withColumnRenamed("n", "c"), counts, ks, [F.desc("c"), F.asc("record_id")])
    lru = baselines.lru_k_rank(raw, 2, "backward")
    out = hitrate.loss(perfect, hitrate.curve(lru, counts, ks, [F.asc("rank")]), "lru2")
    for a in LOSS_DECAYS:
        ranked = hitrate.curve(smoothing.heat(log, a), counts, ks, selection.official())
        out = out.unionAll(hitrate.loss(perfect, ranked, f"es_{a}"))
    return out


@query(_loss_sql(S.N_PART, S.ZIPF_LOG))
def hitrate_loss_curve(spark, d):
    """Loss in hit rate against the perfect classifier at all hot sizes, skewed log."""
    n, size, _ = sizes(spark, d)
    return _losses(spark, zipf_raw(spark, d), n, size)


@query(_loss_sql(S.N_CUSTOMER, S.NONUNIFORM_LOG))
def hitrate_loss_nonuniform(spark, d):
    """The same for the less skewed log."""
    n, size, _ = sizes(spark, d, "customer")
    return _losses(spark, nonuniform_raw(spark, d), n, size)


COIN = S.h32("3", "txn_id") + " % 1000000 < 100000"


@query(S.with_(S.RAW) + f"SELECT seq, txn_id, record_id FROM raw WHERE {COIN}")
def sample_by_txn(spark, d):
    return sampling.by_transaction(workloads.raw_trace(spark, d), 0.1).select("seq", "txn_id", "record_id")


@query(S.with_(S.RAW) + f"SELECT seq, record_id FROM raw WHERE {S.h32('3')} % 1000000 < 100000")
def sample_by_access(spark, d):
    return sampling.by_access(workloads.raw_trace(spark, d), 0.1).select("seq", "record_id")


@query(S.with_(S.RAW) + f"SELECT count(*) AS accesses, count(*) FILTER (WHERE {COIN}) AS kept, round(1 - count(*) FILTER (WHERE {COIN}) / count(*), 9) AS saved FROM raw")
def sample_saving(spark, d):
    raw = workloads.raw_trace(spark, d)
    return sampling.realised(raw, sampling.by_transaction(raw, 0.1))


RATES = (1.0, 0.5, 0.1, 0.01)


def _sampled_sql(i: int, a: float, rate: float) -> str:
    return f"""s{i} AS (SELECT * FROM z WHERE {S.h32('3', 'txn_id')} % 1000000 < {int(rate * 1_000_000)}), {S.log(S.SLICE_PART, f's{i}', f'l{i}')}, {S.heat(a, log_name=f'l{i}', name=f'h{i}')}, {S.hot(S.K_PART, f'h{i}', f'k{i}')}"""


@query(S.with_(S.zipf(), "n AS (SELECT record_id, count(*) AS n FROM z GROUP BY 1)", *(_sampled_sql(i, a, r) for i, (a, r) in enumerate((a, r) for a in (0.05, 0.001) for r in RATES)))
       + " UNION ALL ".join(f"SELECT {a}::DOUBLE AS decay, {r}::DOUBLE AS rate, round(coalesce((SELECT sum(n) FROM n JOIN k{i} USING (record_id)), 0) / (SELECT count(*) FROM z), 9) AS hit_rate" for i, (a, r) in enumerate((a, r) for a in (0.05, 0.001) for r in RATES)))
def sampling_penalty(spark, d):
    """Hit rate over all accesses when the hot set comes from a sampled log."""
    raw, (_, size, k), out = zipf_raw(spark, d), sizes(spark, d), None
    for a in (0.05, 0.001):
        for r in RATES:
            log = clock.assign_slices(sampling.by_transaction(raw, r), size).select("record_id", "slice")
            one = hitrate.of_set(raw, forward.classify(log, k, a).hot).select(F.lit(a).alias("decay"), F.lit(r).alias("rate"), "hit_rate")
            out = one if out is None else out.unionAll(one)
    return out


@query("SELECT round(i / 100.0, 6) AS p, round(sqrt(0.05 * (i / 100.0) * (1 - i / 100.0) / 1.95), 9) AS standard_error FROM range(0, 101) t(i)")
def es_standard_error(spark, d):
    return theory.es_curve(spark, 0.05)


PS = (0.01, 0.05, 0.1, 0.5)


def _pmf_sql(k: int, value: str) -> str:
    return f"""WITH g AS (SELECT p, d FROM (VALUES {', '.join(f'({p}::DOUBLE)' for p in PS)}) v(p), range({k}, 5001) r(d)),
  c AS (SELECT p, d, sum(CASE WHEN d = {k} THEN 0.0::DOUBLE ELSE ln(d - 1) - ln(d - {k}) END) OVER (PARTITION BY p ORDER BY d) AS lc FROM g),
  m AS (SELECT p, d, exp(lc + {k} * ln(p) + (d - {k}) * ln(1 - p)) AS w, {value} AS e FROM c)
  SELECT p, round(sum(w), 6) AS mass, round(sum(w * e), 6) AS mean, round(sqrt(greatest(sum(w * e * e) - sum(w * e) * sum(w * e), 0.0)), 6) AS standard_error FROM m GROUP BY p"""


def _six(df: DataFrame) -> DataFrame:
    return df.select("p", *(F.round(c, 6).alias(c) for c in ("mass", "mean", "standard_error")))


@query(_pmf_sql(2, "2.0 / d"))
def lru2_distribution(spark, d):
    return _six(theory.lru_k_distribution(spark, list(PS), 2))


@query(_pmf_sql(1, "1.0 / d"))
def lru2_gap_distribution(spark, d):
    return _six(theory.lru_k_distribution(spark, list(PS), 2, "gap"))


@query(_pmf_sql(3, "2.0 / (d - 1)"))
def lru3_unbiased_distribution(spark, d):
    return _six(theory.lru_k_distribution(spark, list(PS), 3, "unbiased"))


@query("SELECT b AS record_bytes, round(500.0 / 50000 / (b * 10.0 / 1073741824), 6) AS seconds FROM (VALUES (100), (200), (400), (800), (4096)) v(b)")
def break_even(spark, d):
    rows = spark.createDataFrame([(b,) for b in (100, 200, 400, 800, 4096)], "record_bytes int")
    return rows.select("record_bytes", F.round(economics.break_even_seconds(500.0, 50_000, 10.0, F.col("record_bytes")), 6).alias("seconds"))


@query("SELECT CAST(g AS BIGINT) AS gib, g * 10.0::DOUBLE AS dram_cost, g * 0.5::DOUBLE AS flash_cost, 20.0::DOUBLE AS ratio FROM (VALUES (64), (128), (256), (512), (1024), (2048)) v(g)")
def storage_cost(spark, d):
    return economics.storage_cost(spark.createDataFrame([(g,) for g in (64, 128, 256, 512, 1024, 2048)], "gib long"), 10.0, 0.5)


@query("SELECT count(*) * 16 AS queue_bytes, 1.25::DOUBLE AS access_cost FROM part")
def cache_overhead(spark, d):
    n, cost = economics.cache_overhead(workloads.universe(spark, d))
    return spark.createDataFrame([(n, cost)], "queue_bytes long, access_cost double")


@query(S.with_(S.ZIPF_LOG) + "SELECT count(DISTINCT record_id) AS entries FROM log")
def footprint_forward(spark, d):
    return hitrate.entries_forward(zipf_log(spark, d))


@query(S.with_(S.ZIPF_LOG, "x AS (SELECT min(slice) AS b, (max(slice) - min(slice) + 8) // 8 AS len FROM log)") + "SELECT count(*) AS entries FROM (SELECT DISTINCT (slice - b) // len, record_id FROM log, x)")
def footprint_forward_parallel(spark, d):
    return hitrate.entries_forward_parallel(zipf_log(spark, d), 8)


@query()
def footprint_all(spark, d):
    """Table entries of every classifier at several hot sizes."""
    n, size, _ = sizes(spark, d)
    return footprint.sweep(zipf_log(spark, d), [max(1, n // 100), n // 10, 4 * n // 10], A, 8)


AGREE = HOT_ZIPF.rstrip() + ",\n" + PERFECT + """, c AS (SELECT (SELECT count(*) FROM hot) AS f, (SELECT count(*) FROM best) AS t, (SELECT count(*) FROM hot JOIN best USING (record_id)) AS x)
  SELECT f AS found, t AS true, x AS both, f + t - 2 * x AS misclassified, round(x / f, 9) AS precision, round(x / t, 9) AS recall, round(x / (f + t - x), 9) AS jaccard FROM c"""


@query(AGREE)
def agreement(spark, d):
    k = sizes(spark, d)[2]
    return hitrate.agreement(forward.classify(zipf_log(spark, d), k, A).hot, baselines.perfect(zipf_raw(spark, d), k))


@query(S.with_(S.EVENTS_LOG, S.heat(), """n AS (SELECT record_id, count(*) AS n FROM raw GROUP BY 1),
  r AS (SELECT rank() OVER (ORDER BY heat DESC) + (count(*) OVER (PARTITION BY heat) - 1) / 2 AS ra, rank() OVER (ORDER BY n DESC) + (count(*) OVER (PARTITION BY n) - 1) / 2 AS rb FROM (SELECT record_id, round(heat, 9) AS heat, n FROM heat JOIN n USING (record_id)))""") + "SELECT round(corr(ra, rb), 9) AS spearman FROM r")
def rank_correlation(spark, d):
    heats = smoothing.heat(events_log(spark, d), A).withColumn("heat", F.round("heat", 9))
    return hitrate.rank_correlation(heats, baselines.counts(workloads.events_trace(spark, d)), "heat", "n")


@query(S.with_(S.zipf(), "n AS (SELECT record_id, count(*) AS n FROM z GROUP BY 1)", "c AS (SELECT sum(n) OVER (ORDER BY n DESC, record_id ROWS UNBOUNDED PRECEDING) AS cum FROM n)") + "SELECT cover AS coverage, (SELECT count(*) FROM c WHERE cum < cover * (SELECT count(*) FROM z)) + 1 AS k FROM (VALUES (0.5::DOUBLE), (0.8), (0.9)) v(cover)")
def choose_k_coverage(spark, d):
    counts = baselines.counts(zipf_raw(spark, d))
    return spark.createDataFrame([(c, selection.choose_k("coverage", counts=counts, coverage=c)) for c in (0.5, 0.8, 0.9)], "coverage double, k long")


@query(S.with_(S.EVENTS_LOG, S.heat()) + f"SELECT (SELECT count(*) // 10 FROM users) AS by_fraction, 1000000 // 200 AS by_memory, (SELECT count(*) FROM heat WHERE heat >= 0.06) AS by_break_even".replace("users", "(SELECT DISTINCT record_id FROM heat) users"))
def choose_k_modes(spark, d):
    heats = smoothing.heat(events_log(spark, d), A)
    n = heats.count()
    row = (n // 10, selection.choose_k("memory", memory_bytes=1_000_000, record_bytes=200), selection.choose_k("break_even", heats=heats, cut=0.06))
    return spark.createDataFrame([row], "by_fraction long, by_memory long, by_break_even long")


ROUNDS, STEP = 4, 100
_PLAIN = S.with_(S.ZIPF_LOG, "x AS (SELECT min(slice) AS b, max(slice) AS t FROM log)", "acc AS (SELECT record_id, seq // " + S.SLICE_PART + " AS slice FROM z)") + " UNION ALL ".join(f"""
  (WITH d AS (SELECT greatest(t - {STEP * r} + 1, b) AS f, greatest(t - {STEP * (r - 1)} + 1, b) AS e FROM x),
   st AS (SELECT record_id, sum({A} * pow(1 - {A}, (SELECT t FROM x) - slice)) AS est FROM log WHERE slice >= (SELECT f FROM d) GROUP BY 1),
   bd AS (SELECT est + (SELECT pow(1 - {A}, t - b + 1) FROM x) AS lo, est + (SELECT pow(1 - {A}, t - f + 1) FROM x, d) AS up FROM st),
   k AS (SELECT lo FROM bd ORDER BY lo DESC LIMIT 1 OFFSET (SELECT {S.K_PART} - 1))
   SELECT {r} AS round, (SELECT f FROM d) AS from_slice, (SELECT count(*) FROM acc WHERE slice >= (SELECT f FROM d) AND slice < (SELECT e FROM d) {'OR slice = (SELECT t FROM x) AND slice >= (SELECT f FROM d)' if r == 1 else ''}) AS rows_read,
     (SELECT count(*) FROM st) AS entries, (SELECT round(lo, 9) FROM k) AS kth_lower, (SELECT CAST(floor((SELECT t FROM x) - ln(lo - 1e-11) / ln(1 - {A})) AS BIGINT) FROM k) AS accept_slice,
     (SELECT count(*) FROM bd, k WHERE up >= k.lo - 1e-11) AS contenders)""" for r in range(1, ROUNDS + 1))


@query(_PLAIN)
def trace_plain_rounds(spark, d):
    """What the backward scan sees round by round when nothing is left out: rounds of 100 slices, without gate, pruning and stop."""
    raw = clock.assign_slices(zipf_raw(spark, d), sizes(spark, d)[1]).select("record_id", "slice")
    c = backward.classify(raw, sizes(spark, d)[2], A, chunk=STEP, first_depth=STEP, gate=False, prune_state=False, stop=False, max_rounds=ROUNDS)
    return c.trace(spark).select("round", "from_slice", "rows_read", F.col("entries_before").alias("entries"), F.round("kth_lower", 9).alias("kth_lower"), "accept_slice", F.col("entries_after").alias("contenders"))


@query("WITH s AS (" + STACK + ") SELECT k AS capacity, (SELECT count(*) FROM events) AS accesses, count(*) FILTER (WHERE distance <= k) AS hits FROM s, (VALUES (5), (50), (500)) v(k) GROUP BY k")
def cache_lru_events(spark, d):
    """The LRU simulator against stack distances."""
    found = caches.simulate(workloads.events_trace(spark, d), ["lru"], [5, 50, 500])
    return found.select(F.col("capacity").cast("int").alias("capacity"), "accesses", "hits")


@query("SELECT true AS near_share, true AS only_strata")
def sample_by_stratum(spark, d):
    """Rates by stratum: a tenth of one, half of another, nothing of the others; the shares kept are near those."""
    raw = zipf_raw(spark, d).withColumn("stratum", F.col("record_id") % 3)
    kept = sampling.by_stratum(raw, "stratum", {0: 0.1, 1: 0.5}).groupBy("stratum").agg(F.count("*").alias("kept"))
    both = raw.groupBy("stratum").agg(F.count("*").alias("all")).join(kept, "stratum", "left").fillna(0, ["kept"])
    want = F.when(F.col("stratum") == 0, 0.1).when(F.col("stratum") == 1, 0.5).otherwise(0.0)
    slack = 5 * F.sqrt(want * (1 - want) / F.col("all"))
    return both.agg(F.every(F.abs(F.col("kept") / F.col("all") - want) <= slack).alias("near_share"), F.every((F.col("stratum") < 2) | (F.col("kept") == 0)).alias("only_strata"))


@query("SELECT count(*) AS records, true AS hash_within, true AS sketch_within, true AS rank_within FROM (SELECT DISTINCT record_id FROM z)".join([Z, ""]))
def approx_within_bounds(spark, d):
    """Approximate distinct counts within 5 standard errors, and the approximate k-th heat within its rank error."""
    heats = smoothing.heat(zipf_log(spark, d), A)
    n = heats.count()
    row = heats.agg(F.approx_count_distinct("record_id", 0.02).alias("h"), F.hll_sketch_estimate(F.hll_sketch_agg("record_id")).alias("s")).first()
    k = sizes(spark, d)[2]
    above = heats.where(F.col("heat") > selection.approx_kth(heats, "heat", k)).count()
    return spark.createDataFrame([(n, abs(row["h"] - n) <= 0.1 * n, abs(row["s"] - n) <= 0.1 * n, abs(above - k) <= max(2, n / 10_000 + 1))], "records long, hash_within boolean, sketch_within boolean, rank_within boolean")


@query()
def approx_kth(spark, d):
    """k-th heat: exact by sort, exact by counts in bins, and approximate."""
    heats = smoothing.heat(zipf_log(spark, d), A).cache()
    k = sizes(spark, d)[2]
    row = (k, selection.kth_largest(heats, "heat", k, "sort"), selection.kth_largest(heats, "heat", k, "histogram"), selection.approx_kth(heats, "heat", k), selection.approx_distinct(heats, "record_id"))
    heats.unpersist()
    return spark.createDataFrame([row], "k long, by_sort double, by_bins double, approximate double, records long")


def _volatility_sql(windows: int) -> str:
    parts = [S.ZIPF_LOG, f"x AS (SELECT min(slice) AS b, max(slice) AS t, (max(slice) - min(slice) + {windows}) // {windows} AS size FROM log)"]
    for w in range(windows):
        first, last = f"(SELECT b + {w} * size FROM x)", f"(SELECT least(t, b + {w + 1} * size - 1) FROM x)"
        parts.append(f"v{w} AS (SELECT record_id, sum({A} * pow(1 - {A}, {last} - slice)) + pow(1 - {A}, {last} - {first} + 1) AS heat FROM log WHERE slice BETWEEN {first} AND {last} GROUP BY 1), {S.hot(S.K_PART, f'v{w}', f'k{w}')}")
    both = lambda w: f"(SELECT count(*) FROM k{w} JOIN k{w - 1} USING (record_id))"
    return S.with_(*parts) + " UNION ALL ".join(f'SELECT {w} AS "window", round({both(w)} / ((SELECT count(*) FROM k{w}) + (SELECT count(*) FROM k{w - 1}) - {both(w)}), 9) AS jaccard' for w in range(1, windows))


@query(_volatility_sql(4))
def volatility(spark, d):
    return diagnostics.volatility(zipf_log(spark, d), sizes(spark, d)[2], A, 4)


@query(f"""WITH q AS (SELECT p, rate, p * rate AS e FROM (VALUES (0.5::DOUBLE), (0.1), (0.01)) a(p), (VALUES {', '.join(f'({r}::DOUBLE)' for r in RATES)}) b(rate)),
  s AS (SELECT *, sqrt({A} * e * (1 - e) / (2 - {A})) AS se FROM q)
  SELECT p, rate, round(e, 9) AS estimate, round(se, 9) AS standard_error, round(e / se, 9) AS ratio, e >= 2 * se AS reliable FROM s""")
def sample_floor(spark, d):
    found = _sample_floor(spark)
    return found.select("p", "rate", *(F.round(c, 9).alias(c) for c in ("estimate", "standard_error", "ratio")), "reliable")


def _sample_floor(spark) -> DataFrame:
    rows = [(p, r, *diagnostics.sample_floor(p, A, r).values()) for p in (0.5, 0.1, 0.01) for r in RATES]
    return spark.createDataFrame(rows, "p double, rate double, estimate double, standard_error double, ratio double, reliable boolean")


@query(S.with_(S.ZIPF_LOG, S.heat(e0=0.0), "t AS (SELECT record_id, count(*) / (SELECT max(slice) - min(slice) + 1 FROM log) AS p FROM log GROUP BY 1)") + "SELECT count(*) AS records, round(avg(heat - p), 9) AS bias, round(sqrt(avg((heat - p) * (heat - p))), 9) AS rmse FROM heat JOIN t USING (record_id)")
def estimator_error(spark, d):
    """Error of heat against each record's share of slices."""
    log = clock.presence(zipf_log(spark, d))
    begin, end = clock.extent(log)
    truth = log.groupBy("record_id").agg((F.count("*") / F.lit(end - begin + 1)).alias("p"))
    return theory.empirical_error(smoothing.heat(log, A, initial=0.0), truth)


def _workloads(spark, d, size: int | None = None) -> dict:
    """Both distributions, stored by slice and stream: name -> (log, records)."""
    n, own, _ = sizes(spark, d)
    m, theirs, _ = sizes(spark, d, "customer")
    return {"skewed": (stored(zipf_log(spark, d, size or own), 8), n), "nonuniform": (stored(clock.assign_slices(nonuniform_raw(spark, d), size or theirs).select("record_id", "slice"), 8), m)}


def _hot_sizes(spark, d, workload: str) -> DataFrame:
    log, n = _workloads(spark, d)[workload]
    rows = [r for s in SHARES for r in footprint.measure(log, workload, f"hot={s}", max(1, int(n * s)), A, 8)]
    return spark.createDataFrame(rows, footprint.MEASURED)


@query()
def hot_size_sweep(spark, d):
    """Time, rows read, table entries and depth of all five methods at hot sets of .1 to 80 % of the records, skewed log."""
    return _hot_sizes(spark, d, "skewed")


@query()
def hot_size_sweep_nonuniform(spark, d):
    """The same for the less skewed log."""
    return _hot_sizes(spark, d, "nonuniform")


def _slice_sizes(spark, d, workload: str) -> DataFrame:
    n = sizes(spark, d, "part" if workload == "skewed" else "customer")[0]
    rows = []
    for size in sorted({max(1, n // 1000), max(1, n // 100), max(1, n // 10), n, 5 * n}):
        log, _ = _workloads(spark, d, size)[workload]
        rows += footprint.measure(log, workload, f"slice={size}", n // 10, A, 8)
    return spark.createDataFrame(rows, footprint.MEASURED)


@query()
def slice_size_sweep(spark, d):
    """All five methods at slices of .1 % to 500 % of the number of records: slices near the hot set's size and larger keep bounds
    overlapping, and the backward scans read on to the start."""
    return _slice_sizes(spark, d, "skewed")


@query()
def slice_size_sweep_nonuniform(spark, d):
    """The same for the less skewed log."""
    return _slice_sizes(spark, d, "nonuniform")


SET_SHARES, METHODS = (0.001, 0.2, 0.8), ("forward", "forward_by_record", "forward_by_slices", "backward", "backward_parallel")


def _sets_sql(setting: str, k: str, ranked: str) -> str:
    """The rows of all methods, which must find one and the same set."""
    methods = ", ".join(f"('{m}')" for m in METHODS)
    return f"SELECT * FROM (SELECT CAST({setting} AS DOUBLE) AS setting, method FROM (VALUES {methods}) m(method)), (SELECT {k} AS k, count(*) AS records, CAST(sum(record_id * (record_id % 1009 + 1)) AS BIGINT) AS id_sum FROM {ranked} WHERE rank <= {k})"


_ALL = "ranked AS (SELECT record_id, row_number() OVER (ORDER BY round(heat, 12) DESC, record_id) AS rank FROM heat)"


@query(S.with_(S.NONUNIFORM_LOG, S.heat(), _ALL) + " UNION ALL ".join(_sets_sql(s, f"(SELECT greatest(1, CAST(floor({S.N_CUSTOMER} * {s}::DOUBLE) AS BIGINT)))", "ranked") for s in SET_SHARES))
def hot_size_sets_nonuniform(spark, d):
    """Every method's hot set at .1, 20 and 80 % of the records, less skewed log: all are the same."""
    log, n = _workloads(spark, d)["nonuniform"]
    found = [footprint.hot_sets(log, s, max(1, int(n * s)), A, 8) for s in SET_SHARES]
    return found[0].unionAll(found[1]).unionAll(found[2])


_SET_SLICES = {0.001: f"greatest(1, {S.N_PART} // 1000)", 1: S.N_PART, 5: f"(5 * {S.N_PART})"}


@query(S.with_(S.zipf(), *(f"{S.log(size, 'z', f'log{i}')}, {S.heat(log_name=f'log{i}', name=f'heat{i}')}, {S.hot(S.K_PART, f'heat{i}', f'hot{i}')}" for i, size in enumerate(_SET_SLICES.values())))
       + " UNION ALL ".join(_sets_sql(s, S.K_PART, f"hot{i}") for i, s in enumerate(_SET_SLICES)))
def slice_size_sets(spark, d):
    """Every method's hot set at slices of .1, 100 and 500 % of the number of records, skewed log: all are the same."""
    n = sizes(spark, d)[0]
    found = [footprint.hot_sets(_workloads(spark, d, max(1, size))["skewed"][0], s, n // 10, A, 8) for s, size in ((0.001, n // 1000), (1, n), (5, 5 * n))]
    return found[0].unionAll(found[1]).unionAll(found[2])


def _experiment(raw: DataFrame, n: int, size: int, rates=(1.0, 0.1)) -> DataFrame:
    """method, rate, k, perfect, hit_rate, loss: smoothing (by decay), LRU-2, ARC and LRU against the perfect classifier at
    several hot sizes, with the whole log and with a tenth of it.  Smoothing is scored by its final set, caches online."""
    ks, decays = sorted({max(1, int(n * s)) for s in (0.01, 0.05, 0.1, 0.3)}), (0.05, 0.001)
    counts = staged(baselines.counts(raw), "counts")
    perfect = hitrate.curve(counts.withColumnRenamed("n", "c"), counts, ks, [F.desc("c"), F.asc("record_id")])
    cached = hitrate.of_trace(caches.simulate(raw, ["lru2", "arc", "lru"], ks, rates)).select(F.col("policy").alias("method"), "rate", F.col("capacity").alias("k"), "hit_rate")
    out = cached.join(F.broadcast(perfect.select("k", F.col("hit_rate").alias("perfect"))), "k").select("method", "rate", "k", "perfect", "hit_rate", F.round(F.col("perfect") - F.col("hit_rate"), 9).alias("loss"))
    for rate in rates:
        log = clock.assign_slices(sampling.by_transaction(raw, rate) if rate < 1 else raw, size).select("record_id", "slice")
        heats = staged(smoothing.heats(log, decays), "heats")
        for j, a in enumerate(decays):
            curve = hitrate.curve(heats.select("record_id", F.col(f"heat_{j}").alias("heat")), counts, ks, selection.official())
            out = out.unionByName(hitrate.loss(perfect, curve, f"es_{a}").withColumn("rate", F.lit(rate)))
    return out


@query()
def accuracy_skewed(spark, d):
    n, size, _ = sizes(spark, d)
    return _experiment(zipf_raw(spark, d), n, size)


@query()
def accuracy_nonuniform(spark, d):
    n, size, _ = sizes(spark, d, "customer")
    return _experiment(nonuniform_raw(spark, d), n, size)


@query()
def classification_times(spark, d):
    """method, k, seconds, rows_read, entries of every classifier on one stored log: wall time is this machine's."""
    return footprint.timed(zipf_log(spark, d), [sizes(spark, d)[0] // 100, sizes(spark, d)[2]], A, 8)
