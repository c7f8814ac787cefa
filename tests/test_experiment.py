"""The accuracy experiment against plain Python, and what it shuffles."""

import random

from heatsplit.operators import caches
from heatsplit.plans import measure_queries
from tests import brute


def test_experiment_against_plain_python(spark):
    rng = random.Random(4)
    t = rng.choices(range(1, 101), [1 / (i + 1) for i in range(100)], k=3000)
    raw = spark.createDataFrame([(i, i, r) for i, r in enumerate(t)], "seq long, txn_id long, record_id long")
    frame = measure_queries._experiment(raw, 100, 10)
    got = {(r["method"], r["rate"], r["k"]): (r["perfect"], r["hit_rate"]) for r in frame.collect()}
    assert len(got) == 40
    counts = {r: t.count(r) for r in set(t)}
    for k in (1, 5, 10, 30):
        best = round(sum(sorted(counts.values(), reverse=True)[:k]) / 3000, 9)
        for rate in (1.0, 0.1):
            for p in ("lru2", "arc", "lru"):
                assert got[p, rate, k] == (best, round(caches.run(p, k, range(3000), t, rate)[1] / 3000, 9))
        for a in (0.05, 0.001):
            hot = brute.hot([(r, i // 10) for i, r in enumerate(t)], k, a)
            assert got[f"es_{a}", 1.0, k] == (best, round(sum(counts[r] for r in hot) / 3000, 9))
    assert "FlatMapGroupsInPandas" not in frame._jdf.queryExecution().executedPlan().toString()  # groups would take a copy of the log for each setting
