import math
import random

import pytest
from pyspark.sql import functions as F

from heatsplit.functions import economics, theory
from heatsplit.operators import baselines, caches, diagnostics, hitrate, placement, sampling, selection
from heatsplit.sources import logio, workloads
from tests import brute


def trace(n=2000, records=60, seed=3):
    rng = random.Random(seed)
    return rng.choices(range(records), [1 / (i + 1) for i in range(records)], k=n)


@pytest.mark.parametrize("capacity", [1, 5, 30])
def test_caches_against_plain_versions(capacity):
    t = trace()
    seqs = range(len(t))
    assert caches.run("lru", capacity, seqs, t)[1] == brute.lru_hits(t, capacity)
    assert caches.run("lru2", capacity, seqs, t)[1] == brute.lru_k_hits(t, capacity, 2)
    assert caches.run("lru3", capacity, seqs, t)[1] == brute.lru_k_hits(t, capacity, 3)
    assert sum(d is not None and d <= capacity for d in caches._distances(seqs, t)) == brute.lru_hits(t, capacity)


def test_arc_invariants_and_hits():
    cache, c, hits = caches.Arc(10), 10, 0
    for r in trace(5000):
        hits += cache.access(r)
        sizes = [len(x) for x in (cache.recent, cache.often, cache.ghost_recent, cache.ghost_often)]
        assert sizes[0] + sizes[1] <= c and sizes[0] + sizes[2] <= c and sum(sizes) <= 2 * c and 0 <= cache.target <= c
    assert hits > brute.lru_hits(trace(5000), 10)


def test_mru_and_sampled_upkeep():
    t = trace()
    assert caches.run("mru", 5, range(len(t)), t)[1] > 0
    full, sampled = (caches.run("lru", 10, range(len(t)), t, rate)[1] for rate in (1.0, 0.1))
    assert sampled < full


def test_simulation_in_spark_equals_local(spark):
    t = trace(500)
    raw = spark.createDataFrame(list(enumerate(t)), "seq long, record_id long")
    got = {(r["policy"], r["capacity"]): r["hits"] for r in caches.simulate(raw, ["lru", "arc"], [5, 9]).collect()}
    assert got == {(p, c): caches.run(p, c, range(500), t)[1] for p in ("lru", "arc") for c in (5, 9)}
    assert {r["record_id"] for r in caches.residents(raw, "lru", 5).collect()} == caches.run("lru", 5, range(500), t)[2]


def test_stack_distances_in_levels(spark):
    for seed, n, records in ((1, 700, 40), (2, 300, 3), (3, 64, 64)):
        t = trace(n, records, seed)
        raw = spark.createDataFrame([(3 * i + 5, r) for i, r in enumerate(t)], "seq long, record_id long")  # a log with gaps
        got = {r["seq"]: r["distance"] for r in caches.lru_stack_distance(raw).collect()}
        assert got == {3 * i + 5: d for i, d in enumerate(caches._distances(range(n), t))}
    assert caches.lru_stack_distance(raw.limit(0)).count() == 0


@pytest.mark.parametrize("capacity", [1, 5, 30])
def test_arc_against_lists(capacity):
    for seed in range(4):
        t = trace(1500, 60, seed)
        assert caches.run("arc", capacity, range(len(t)), t)[1] == brute.arc_hits(t, capacity)


def test_mru_against_a_list():
    t, held, hits = trace(), [], 0
    for r in t:
        hits += r in held
        if r in held:
            held.remove(r)
        elif len(held) == 5:
            held.pop()
        held.append(r)
    assert caches.run("mru", 5, range(len(t)), t)[1] == hits


def test_standard_errors(spark):
    a = 0.05
    rng = random.Random(1)
    for p in (0.05, 0.5):
        e, seen = p, []
        for _ in range(60_000):
            e = a * (rng.random() < p) + (1 - a) * e
            seen.append(e)
        mean = sum(seen) / len(seen)
        se = math.sqrt(sum((x - mean) ** 2 for x in seen) / len(seen))
        assert abs(se / theory.es_standard_error(p, a) - 1) < 0.08
    law = {r["p"]: r for r in theory.lru_k_distribution(spark, [0.05, 0.1, 0.5], 2).collect()}
    assert all(abs(r["mass"] - 1) < 1e-6 for r in law.values())
    assert abs(law[0.1]["mean"] - 0.1654) < 1e-3 and abs(law[0.1]["standard_error"] - 0.1489) < 1e-3
    unbiased = theory.lru_k_distribution(spark, [0.1], 3, "unbiased").first()
    assert abs(unbiased["mean"] - 0.1) < 1e-6
    assert law[0.5]["standard_error"] > theory.es_standard_error(0.5, a)
    assert abs(theory.equal_accuracy_k(0.5, 0.05) - 19.5) < 1e-9


def test_economics():
    f = economics.break_even_seconds
    assert f(500, 50_000, 10, 400) == pytest.approx(f(500, 50_000, 10, 200) / 2)
    assert f(500, 50_000, 10, 200, 0.5) > f(500, 50_000, 10, 200)
    assert economics.heat_cut(60, 3600) == pytest.approx(1 / 60) and economics.heat_cut(60, 1) == 1.0
    assert economics.cache_overhead(1_000_000) == (16_000_000, 1.25)


def test_sampling_keeps_transactions_whole(spark):
    raw = spark.range(20_000).select(F.col("id").alias("seq"), (F.col("id") % 3000).alias("txn_id"), F.col("id").alias("record_id"))
    kept = sampling.by_transaction(raw, 0.1)
    whole = kept.groupBy("txn_id").agg(F.count("*").alias("n")).join(raw.groupBy("txn_id").agg(F.count("*").alias("m")), "txn_id")
    assert whole.where("n <> m").count() == 0
    assert abs(kept.select("txn_id").distinct().count() / 3000 - 0.1) < 4 * math.sqrt(0.09 / 3000)
    assert kept.exceptAll(sampling.by_transaction(raw, 0.1)).count() == 0
    assert sampling.by_access(raw, 0.0).count() == 0


def test_zipf_exact_follows_its_law(spark):
    raw = spark.range(20_000).select(F.col("id").alias("seq"))
    ids = spark.range(1, 51).select(F.col("id").alias("p"))
    n = {r["record_id"]: r["n"] for r in baselines.counts(workloads.zipf_exact(raw, ids, "p")).collect()}
    assert sum(n.values()) == 20_000
    total = sum(1 / j for j in range(1, 51))
    for j in (1, 2, 10):
        want = 20_000 / j / total
        assert abs(n[j] - want) < 5 * math.sqrt(want)


def test_hit_rates_and_agreement(spark):
    raw = spark.createDataFrame([(i, r) for i, r in enumerate([1, 1, 1, 2, 2, 3])], "seq long, record_id long")
    hot = spark.createDataFrame([(1,), (9,)], "record_id long")
    assert hitrate.of_set(raw, hot).first()["hit_rate"] == 0.5
    assert hitrate.of_set(raw, hot.limit(0)).first()["hits"] == 0
    a = hitrate.agreement(hot, baselines.perfect(raw, 2)).first()
    assert (a["both"], a["misclassified"], a["precision"]) == (1, 2, 0.5)
    counts = baselines.counts(raw)
    curve = {r["k"]: r["hits"] for r in hitrate.curve(counts.withColumnRenamed("n", "c"), counts, [1, 2, 5], [F.desc("c")]).collect()}
    assert curve == {1: 3, 2: 5, 5: 6}
    assert selection.choose_k("coverage", counts=counts, coverage=0.6) == 2
    changes = {r["record_id"]: r["change"] for r in placement.delta(hot, baselines.perfect(raw, 2)).collect()}
    assert changes == {1: "stay", 9: "demote", 2: "promote"}


def test_lru_k_modes(spark):
    raw = spark.createDataFrame([(0, 1), (1, 1), (5, 2), (6, 3), (7, 2)], "seq long, record_id long")
    gap = [r["record_id"] for r in baselines.lru_k_rank(raw, 2, "gap").orderBy("rank").collect()]
    back = [r["record_id"] for r in baselines.lru_k_rank(raw, 2, "backward").orderBy("rank").collect()]
    assert gap == [1, 2, 3] and back == [2, 1, 3]


def test_marker_log_round_trip(spark):
    rows = [(0, 7, 0), (1, 7, 0), (2, 8, 3), (3, 9, 12)]
    df = spark.createDataFrame(rows, "seq long, record_id long, slice long")
    files = logio.encode_markers(df, 10)
    back = sorted((r["record_id"], r["slice"]) for r in logio.decode_markers(files).collect())
    assert back == sorted((r, s) for _, r, s in rows)
    assert {r["file_id"]: list(r["entries"]) for r in files.collect()} == {0: [0, 7, 7, None, None, None, 8], 1: [12, 9]}


def test_sample_floor():
    assert diagnostics.sample_floor(0.5, 0.05, 1.0)["reliable"] and not diagnostics.sample_floor(0.01, 0.05, 0.01)["reliable"]
    assert not diagnostics.sample_floor(0.5, 0.05, 0.0)["reliable"]


def test_sources_by_name_and_options(spark, sf):
    from heatsplit.sources import logio

    assert logio.source(spark, "parquet", path=f"{sf}/part.parquet").count() == 200
    stream = logio.source(spark, "rate", streaming=True, rowsPerSecond="5")
    assert stream.isStreaming and stream.columns == ["timestamp", "value"]


def test_a_cluster_must_name_its_shared_folder():
    from types import SimpleNamespace

    import pytest

    from heatsplit.session import shared_root

    conf = SimpleNamespace(get=lambda key, default=None: default)
    cluster = SimpleNamespace(conf=conf, sparkContext=SimpleNamespace(master="local-cluster[2,1,1024]", getCheckpointDir=lambda: None))
    with pytest.raises(ValueError):
        shared_root(cluster)


def test_simulation_streams_a_packed_log(spark):
    t = trace(3000)
    raw = spark.createDataFrame([(3 * i + 5, r - 2**40 * (r % 7 == 0)) for i, r in enumerate(t)], "seq long, record_id long")  # gaps, negative and long ids
    seqs, ids = [3 * i + 5 for i in range(3000)], [r - 2**40 * (r % 7 == 0) for r in t]
    found = caches.simulate(raw.repartition(3), ["lru2", "lru3", "arc"], [5, 30], [1.0, 0.1], warmup=1500)
    got = {(r["policy"], r["capacity"], r["rate"]): (r["accesses"], r["hits"]) for r in found.collect()}
    assert got == {(p, c, rate): caches.run(p, c, seqs, ids, rate, warmup=1500)[:2] for p in ("lru2", "lru3", "arc") for c in (5, 30) for rate in (1.0, 0.1)}
    plan = found._jdf.queryExecution().executedPlan().toString()
    assert "FlatMapGroupsInPandas" not in plan and "CartesianProduct" not in plan and "BroadcastNestedLoopJoin" not in plan  # no copy of the log for each setting
    assert found.rdd.getNumPartitions() >= 12  # settings side by side
    shards = caches.simulate(raw, ["lru"], [30], shards=4)
    assert sum(r["accesses"] for r in shards.collect()) == 3000 and shards.select("shard").distinct().count() == 4
    assert caches.simulate(raw.limit(0), ["lru"], [5]).count() == 0


def test_lru_k_holds_no_more_than_its_cache():
    t = trace(20_000, 300)
    cache = caches.LruK(20)
    hits = cache.replay(t)
    assert len(cache.heap) + len(cache.young) == 20 == len(cache.resident())
    assert hits == brute.lru_k_hits(t, 20, 2)
    short = caches.LruK(20, history=30)
    short.replay(t)
    assert len(short.codes) <= 50 and len(short.resident()) == 20


def test_arc_replays_in_batches(spark):
    t, rng = trace(6000, 200, 5), random.Random(2)
    moves = [rng.random() < 0.1 for _ in t]
    for capacity in (1, 10, 60):
        whole, single = caches.Arc(capacity), caches.Arc(capacity)
        hits = sum(whole.replay(t[i:i + 700], moves[i:i + 700]) for i in range(0, len(t), 700))
        assert hits == sum(single.access(r, m) for r, m in zip(t, moves)) and whole.resident() == single.resident()
    raw = spark.createDataFrame(list(enumerate(t)), "seq long, record_id long")
    found = caches.simulate(raw, ["arc"], [10, 60])
    assert {r["capacity"]: r["hits"] for r in found.collect()} == {c: brute.arc_hits(t, c) for c in (10, 60)}
    assert "FlatMapGroupsInPandas" not in found._jdf.queryExecution().executedPlan().toString()  # no whole log in one frame
