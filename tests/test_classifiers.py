import numpy as np
import pytest
from pyspark.sql import functions as F

from heatsplit.operators import backward, forward, parallel_backward, parallel_forward, selection
from heatsplit.operators.parallel_backward import ThresholdSearch
from tests import brute

A = 0.05


def frame(spark, pairs):
    return spark.createDataFrame(pairs, "record_id long, slice long")


def ids(result):
    return sorted(r["record_id"] for r in result.hot.collect())


@pytest.mark.parametrize("seed,k", [(1, 4), (2, 1), (3, 9)])
def test_all_classifiers_agree(spark, seed, k):
    pairs = brute.skewed_log(seed)
    log, want = frame(spark, pairs), sorted(brute.hot(pairs, k, A))
    assert ids(forward.classify(log, k, A)) == want
    assert ids(parallel_forward.by_record(log, k, A, 3)) == want
    assert ids(parallel_forward.by_slices(log, k, A, 3)) == want
    assert ids(backward.classify(log, k, A)) == want
    assert ids(parallel_backward.classify(log, k, A, 3)) == want


def test_backward_stops_early_and_bounds_hold(spark):
    pairs = [(r, t) for r in range(3) for t in range(400)] + [(10 + t % 50, t) for t in range(400)]
    log, exact = frame(spark, pairs), brute.heats(pairs, A)
    c = backward.classify(log, 3, A, first_depth=8)
    assert ids(c) == [0, 1, 2] and c.steps[-1][-1] and c.steps[-1][1] > 0
    for r in c.hot.collect():
        assert r["lo"] - 1e-12 <= exact[r["record_id"]] <= r["up"] + 1e-12
    kth = [s[7] for s in c.steps if s[7] is not None]
    accept = [s[8] for s in c.steps if s[8] is not None]
    assert kth == sorted(kth) and accept == sorted(accept)
    assert c.trace(spark).count() == len(c.steps)


def test_stopping_without_the_unseen_guard_is_wrong(spark):
    """Exactly K records in the table says nothing of records that have not been met."""
    pairs = [(1, 100)] + [(2, t) for t in range(0, 99)]
    log = frame(spark, pairs)
    assert brute.hot(pairs, 1, A) == [2]
    assert ids(backward.classify(log, 1, A, chunk=1, first_depth=1, guard=False)) == [1]
    assert ids(backward.classify(log, 1, A, chunk=1, first_depth=1)) == [2]


def test_accept_slice_keeps_a_record_that_the_inner_floor_drops():
    """K=1: a record seen in the last slice only against one seen in every slice up to 1942."""
    end = 2000
    kth = A + (1 - A) ** (end + 1)
    assert backward.accept_slice(kth, A, end) == 1941
    assert A < (1 - A) ** (end - 1942)
    assert backward.accept_slice(kth, A, end, "eq6_strict") <= 1941
    assert backward.accept_slice(None, A, end) is None and backward.accept_slice(0.0, A, end) is None


def test_gate_holds_for_records(spark):
    chunk = frame(spark, [(1, 9), (1, 3), (2, 3)])
    got = {r["record_id"]: r["est"] for r in backward.accumulate(None, chunk, A, 10, accept=5).collect()}
    assert got.keys() == {1} and abs(got[1] - A * ((1 - A) + (1 - A) ** 7)) < 1e-12


def test_ties_and_extremes(spark):
    tied = frame(spark, [(r, t) for r in (5, 3, 9) for t in range(10)])
    for c in (forward.classify(tied, 2, A), backward.classify(tied, 2, A), parallel_backward.classify(tied, 2, A, 4)):
        assert ids(c) == [3, 5]
    for k, want in ((0, []), (7, [3, 5, 9])):
        assert ids(backward.classify(tied, k, A)) == want and ids(forward.classify(tied, k, A)) == want
        assert ids(parallel_backward.classify(tied, k, A, 2)) == want
    empty = frame(spark, [])
    assert ids(backward.classify(empty, 3, A)) == ids(parallel_backward.classify(empty, 3, A)) == ids(forward.classify(empty, 3, A)) == ids(parallel_forward.by_slices(empty, 3, A, 4)) == []
    one = frame(spark, [(2, 7), (1, 7)])
    assert ids(backward.classify(one, 1, A)) == [1]


def test_controller_follows_the_worked_search():
    """Nine hot records, three streams: 0.7 is too low, 0.8 too high, 0.75 right."""
    s = ThresholdSearch([0.7, 0.6, 0.8], 9)
    replies = {0.7: (11, 21), 0.8: (6, 7), 0.75: (9, 9)}
    asked = [s.q]
    while not s.done(*replies[s.q]):
        asked.append(s.next(replies[s.q][0]))
        asked[-1] = s.q = round(s.q, 12)
    assert asked == [0.7, 0.8, 0.75]


def test_controller_holds_its_threshold_when_only_bounds_are_loose():
    s = ThresholdSearch([0.5], 3)
    assert s.next(3) == 0.5
    assert s.next(4) == 1.0 and s.next(2) == 0.75
    low = ThresholdSearch([0.5], 3)
    assert low.next(1) == 0.0


class PlainStreams:
    """Streams over arrays: a row for each record, a column for each slice, newest first."""

    def __init__(self, seen, n, a):
        self.a, self.n, self.span, self.weights = a, n, seen.shape[1], a * (1 - a) ** np.arange(seen.shape[1])
        self.seen, self.stream = seen, np.arange(len(seen)) % n
        self.depths, self.messages, self.reads = [0] * n, [], 0

    exhausted = property(lambda self: min(self.depths) >= self.span)

    def unseen(self, s):
        return 0.0 if self.depths[s] >= self.span else (1 - self.a) ** self.depths[s]

    def uncovered(self, q):
        return [s for s in range(self.n) if self.depths[s] < self.span and self.unseen(s) >= q - backward.MARGIN]

    def tighten(self, streams=None, depth=None):
        chosen = [s for s in (range(self.n) if streams is None else streams) if self.depths[s] < self.span]
        said = max((self.unseen(s) for s in chosen), default=0.0)
        for s in chosen:
            self.depths[s] = min(self.span, depth or 2 * self.depths[s])
        self.reads += 1
        return said, said

    def bounds(self):
        depth = np.array(self.depths)[self.stream]
        read = self.seen & (np.arange(self.span)[None, :] < depth[:, None])
        met, tail = read.any(axis=1), (1 - self.a) ** self.span
        lo = read @ self.weights + tail
        return lo[met], (lo + (1 - self.a) ** depth - tail)[met], self.stream[met], np.flatnonzero(met)

    def counts(self, thresholds):
        lo, up, stream, _ = self.bounds()
        total, loose = [], []
        for q in thresholds:
            low, high = lo >= q, up >= q - backward.MARGIN
            total.append((int(low.sum()), int(high.sum())))
            loose.append([s for s in range(self.n) if (low != high)[stream == s].any()])
        return total, loose

    def raise_floor(self, q):
        pass


@pytest.mark.parametrize("policy", ["grid", "steps", "bisect"])
def test_search_ends_and_is_right_on_many_logs(policy):
    rng, probes, early = np.random.default_rng(7), [], 0
    for _ in range(300):
        records, slices, n = int(rng.integers(5, 300)), int(rng.integers(20, 1500)), int(rng.choice([1, 3, 8]))
        a, k = float(rng.choice([0.05, 0.01, 0.3])), int(rng.integers(1, max(2, records // 2)))
        share = np.minimum(1.0, rng.choice([0.2, 1.0, 3.0]) / np.arange(1, records + 1) ** rng.choice([0.0, 1.0]))
        seen = rng.random((records, slices)) < share[:, None]
        if rng.random() < 0.3:
            seen[:, : slices // 2] = False  # a quiet night
        if rng.random() < 0.3:
            seen[records // 2 :] = seen[: records - records // 2]  # ties
        heat = np.round(seen @ (a * (1 - a) ** np.arange(slices)) + (1 - a) ** slices, 12)
        alive = np.flatnonzero(seen.any(axis=1))
        want = sorted(alive[np.lexsort((alive, -heat[alive]))][:k].tolist())
        streams = PlainStreams(seen, n, a)
        streams.tighten(depth=16)
        lo, _, stream, _ = streams.bounds()
        at = -(-k // n)
        reports = [float(np.sort(lo[stream == s])[-at]) if (stream == s).sum() >= at else 0.0 for s in range(n)]
        search = ThresholdSearch(reports, k, top=1.0 + (1 - a) ** slices, policy=policy)
        found = parallel_backward.run_search(streams, search)
        lo, up, _, who = streams.bounds()
        if found:
            got, early = sorted(who[up >= search.q - backward.MARGIN].tolist()), early + 1
        else:
            got = sorted(who[np.lexsort((who, -np.round(lo, 12)))][:k].tolist())
        assert got == want
        probes.append(len(streams.messages))
    assert max(probes) <= 100 and early > 50


def test_no_policy_but_the_three():
    with pytest.raises(ValueError):
        ThresholdSearch([0.5], 3, policy="guess")


@pytest.mark.parametrize("stored", [False, True])
def test_gaps_of_empty_slices(spark, tmp_path, stored):
    """Quiet times: ranges of slices without any row, for both backward methods."""
    from heatsplit.sources import logio

    pairs = [(r, t) for r, t in brute.skewed_log(5, slices=40)] + [(r + 100, t + 3000) for r, t in brute.skewed_log(6, slices=6)] + [(7, 900)]
    log = frame(spark, pairs)
    if stored:
        logio.write_log(log, str(tmp_path / "log"), 16, 3)
        log = logio.read_log(spark, str(tmp_path / "log"))
    for k, a, policy in ((6, A, "grid"), (40, 0.002, "steps")):
        want = sorted(brute.hot(pairs, k, a))
        assert ids(backward.classify(log, k, a, first_depth=4)) == want
        assert ids(parallel_backward.classify(log, k, a, 3, first_depth=16, policy=policy)) == want
    c = backward.classify(log, 6, 0.002, first_depth=4, chunk="double")
    assert sum(s[3] == 0 for s in c.steps) > 0 and c.rows_read == len(pairs)


def test_streams_keep_few_records_and_depths_of_their_own(spark):
    pairs = sorted(set(brute.skewed_log(11, records=400, slices=600, per=6)))
    log, want = frame(spark, pairs).repartition(2), sorted(brute.hot(pairs, 6, 0.02))
    lean = parallel_backward.classify(log, 6, 0.02, 4, first_depth=8)
    full = parallel_backward.classify(log, 6, 0.02, 4, first_depth=8, gate=False, prune=False)
    assert ids(lean) == ids(full) == want
    assert lean.max_entries < full.max_entries
    assert {m[0] for m in lean.messages} == {"Initialization", "TightenBounds", "ReportCounts", "Finalize"}
    assert lean.commands(spark).count() == len(lean.messages)


def test_kth_by_group_equals_sort(spark):
    rows = [(g, float((i * 37 + g * 11) % 50) / 7) for g in range(3) for i in range(40 * (g + 1))]
    df = spark.createDataFrame(rows, "g int, v double")
    for k in (1, 17, 41, 100):
        want = {g: sorted((v for h, v in rows if h == g), reverse=True)[k - 1] for g in range(3) if 40 * (g + 1) >= k}
        assert selection.kth_largest_by_group(df, "g", "v", k) == want


@pytest.mark.parametrize("k", [1, 37, 500, 999])
def test_selection_by_bins_equals_sort(spark, k, monkeypatch):
    monkeypatch.setattr(selection, "SMALL_K", 20)
    df = spark.range(999).select(F.col("id").alias("record_id"), (F.col("id") * 31 % 97 / 10.0).alias("heat"))
    want = sorted((i * 31 % 97 / 10.0 for i in range(999)), reverse=True)[k - 1]
    assert selection.kth_largest(df, "heat", k, "histogram") == want
    assert selection.kth_largest(df, "heat", 1000, "histogram") is None
    order = sorted(range(999), key=lambda i: (-(i * 31 % 97 / 10.0), i))[:k]
    assert sorted(r["record_id"] for r in selection.top_k(df, k).collect()) == sorted(order)


def test_one_exchange_when_hashed_by_record(spark):
    from heatsplit.operators import smoothing

    log = frame(spark, brute.skewed_log(1)).repartition(3)
    plan = smoothing.heat(log, A, end=99, begin=0, partitions=4)._jdf.queryExecution().executedPlan().toString()
    assert plan.count("hashpartitioning") == 1


def test_slices_prune_the_stored_log(spark, tmp_path):
    from heatsplit.sources import logio

    logio.write_log(frame(spark, brute.skewed_log(1)), str(tmp_path / "log"), 16, 2)
    piece = logio.slices(logio.read_log(spark, str(tmp_path / "log")), 40, 50, 16)
    plan = piece._jdf.queryExecution().executedPlan().toString()
    assert "PartitionFilters: [isnotnull(slice_bucket" in plan and "GreaterThanOrEqual(slice,40)" in plan
    assert {r["slice"] for r in piece.collect()} == set(range(40, 51))


def test_backward_methods_read_their_folders_only(spark, tmp_path, monkeypatch):
    """The scans of both methods themselves are pruned by the folders of ``write_log``, without being told of them."""
    from heatsplit.sources import logio

    logio.write_log(frame(spark, brute.skewed_log(1)), str(tmp_path / "log"), 16, 4)
    log, plans, plain = logio.read_log(spark, str(tmp_path / "log")), [], logio.slices

    def kept(*args):
        piece = plain(*args)
        plans.append(piece._jdf.queryExecution().executedPlan().toString())
        return piece

    monkeypatch.setattr(logio, "slices", kept)
    assert ids(backward.classify(log, 3, A)) == ids(parallel_backward.classify(log, 3, A, 4)) == sorted(brute.hot(brute.skewed_log(1), 3, A))
    assert len(plans) >= 2 and all("PartitionFilters: [isnotnull(slice_bucket" in p for p in plans)
    assert logio.route(log, 4) is log and "xxhash64" in logio.route(log, 5)._jdf.queryExecution().toString()
