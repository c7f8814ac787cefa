import math

import pytest
from pyspark.sql import functions as F

from heatsplit.operators import clock, parallel_forward, smoothing
from tests import brute

A = 0.05


def frame(spark, pairs):
    return spark.createDataFrame(pairs, "record_id long, slice long")


def as_dict(df, value="heat"):
    return {r["record_id"]: r[value] for r in df.collect()}


@pytest.fixture(scope="module")
def pairs():
    return brute.skewed_log(1, slices=60)


def close(a, b, eps=1e-12):
    assert a.keys() == b.keys()
    assert all(abs(a[k] - b[k]) < eps for k in a)


@pytest.mark.parametrize("initial", [0.0, 1.0])
def test_all_forms_agree(spark, pairs, initial):
    want, log = brute.recurrence(pairs, A, initial), frame(spark, pairs)
    close(brute.heats(pairs, A, initial), want)
    close(as_dict(smoothing.heat(log, A, initial=initial)), want)
    close(as_dict(smoothing.heat(log, A, initial=initial, partitions=3)), want)
    close(as_dict(smoothing.sparse_fold(log, A, initial)), want)
    dense = smoothing.dense_series(log, A, initial).select("record_id", F.element_at("series", -1).alias("heat"))
    close(as_dict(dense), want)
    begin, end = clock.extent(log)
    for n in (1, 3, 100):
        close(as_dict(parallel_forward.merge_segments(parallel_forward.segment_summaries(log, A, n), A, end, begin, initial)), want)


def test_trajectory_crosses_blocks(spark):
    pairs = [(1, 0), (1, 3), (1, 9000), (2, 5000), (2, 12000)]
    got = {(r["record_id"], r["slice"]): r["estimate"] for r in smoothing.trajectory(frame(spark, pairs), A).collect()}
    for r in (1, 2):
        e, last = 1.0, -1
        for t in sorted(s for x, s in pairs if x == r):
            e, last = A + e * (1 - A) ** (t - last), t
            assert abs(got[r, t] - e) < 1e-12


def test_landmark_key_never_underflows(spark):
    got = as_dict(smoothing.landmark_key(frame(spark, [(1, 0), (2, 5), (3, 30000)]), A), "key")
    assert got[3] > got[2] > got[1] and all(map(math.isfinite, got.values()))
    heats = as_dict(smoothing.heat(frame(spark, [(1, 0), (2, 5), (3, 30000)]), A, initial=0.0))
    assert heats[1] == heats[2] == 0.0


def test_repeated_accesses_in_a_slice_count_once(spark):
    log = frame(spark, [(1, 0)] * 5 + [(2, 0)])
    got = as_dict(smoothing.heat(log, A))
    assert got[1] == got[2]


def test_empty_log(spark):
    assert smoothing.heat(frame(spark, []), A).count() == 0
    with pytest.raises(ValueError):
        smoothing.heat(frame(spark, []), 1.5)


def test_sequence_by_offsets_equals_window(spark):
    df = spark.range(500).select((F.col("id") * 7919 % 500).alias("x"))
    a = {r["x"]: r["seq"] for r in clock.with_sequence(df, ["x"], partitions=7).collect()}
    assert a == {x: x for x in range(500)}
    assert a == {r["x"]: r["seq"] for r in clock.with_sequence(df, ["x"], "window").collect()}
    assert clock.with_sequence(df.limit(0), ["x"]).count() == 0


def test_logged_clock_renumbers(spark):
    df = spark.createDataFrame([(10, 1), (20, 2), (30, 3)], "seq long, record_id long")
    got = clock.assign_slices(df, 2, "logged").orderBy("seq").collect()
    assert [r["slice"] for r in got] == [0, 0, 1]


@pytest.mark.parametrize("initial", [0.0, 1.0])
def test_dense_fold_without_arrays(spark, pairs, initial):
    log = frame(spark, pairs + [(7, 0), (8, 59)])
    for a in (A, 0.7):
        want = brute.recurrence(pairs + [(7, 0), (8, 59)], a, initial)
        for span in (1, 16, 64):
            close(as_dict(smoothing.dense_fold(log, a, initial, span=span)), want)
        series = smoothing.dense_series(log, a, initial).select("record_id", F.element_at("series", -1).alias("heat"))
        close(as_dict(series), want)
    later = frame(spark, [(r, s + 5) for r, s in pairs])  # a log that doesn't begin at slice 0
    close(as_dict(smoothing.dense_fold(later, A, initial)), brute.recurrence(pairs, A, initial))
    assert smoothing.dense_fold(frame(spark, []), A).count() == 0


def test_dense_fold_of_a_long_log(spark):
    got = as_dict(smoothing.dense_fold(frame(spark, [(1, 0), (2, 3_000_000_000), (2, 2_999_999_999)]), A))  # more slices than an array has room for
    assert got[1] == 0 and abs(got[2] - (A + A * (1 - A))) < 1e-12


def test_heats_of_several_decays(spark, pairs):
    got = smoothing.heats(frame(spark, pairs + pairs), [A, 0.001]).collect()
    for j, a in enumerate((A, 0.001)):
        close({r["record_id"]: r[f"heat_{j}"] for r in got}, brute.heats(pairs, a))
    assert smoothing.heats(frame(spark, []), [A]).count() == 0
