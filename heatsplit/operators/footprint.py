"""Space and scan depth of the classifiers, from their traces."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..session import staged
from . import backward, forward, hitrate, parallel_backward, parallel_forward
from .clock import extent


def sweep(log: DataFrame, ks: list[int], a: float, n: int) -> DataFrame:
    """method, k, entries: the most table entries that each classifier holds; "min" is the hot set itself."""
    rows = []
    forward = hitrate.entries_forward(log).first()["entries"]
    parallel = hitrate.entries_forward_parallel(log, n).first()["entries"]
    for k in ks:
        back, back_parallel = backward.classify(log, k, a), parallel_backward.classify(log, k, a, n)
        rows += [("min", k, k), ("forward", k, forward), ("forward_parallel", k, parallel), ("backward", k, back.max_entries), ("backward_parallel", k, back_parallel.max_entries)]
    return log.sparkSession.createDataFrame(rows, "method string, k long, entries long")


MEASURED = "workload string, setting string, method string, k long, seconds double, rows_read long, entries long, rounds int, slices_read long, slices long"


def measure(log: DataFrame, workload: str, setting: str, k: int, a: float, n: int, methods: tuple[str, ...] | None = None) -> list[tuple]:
    """A row (MEASURED) for each classifier on a stored log.  Entries are what its tables hold at most: all records for the full
    scan, the records of each segment for a scan by segments, the kept state for the backward scans."""
    begin, end = extent(log)
    slices = end - begin + 1
    forms = {
        "forward": (lambda: forward.classify(log, k, a), lambda c: hitrate.entries_forward(log).first()["entries"]),
        "forward_by_record": (lambda: parallel_forward.by_record(log, k, a, n), lambda c: hitrate.entries_forward(log).first()["entries"]),
        "forward_by_slices": (lambda: parallel_forward.by_slices(log, k, a, n), lambda c: hitrate.entries_forward_parallel(log, n).first()["entries"]),
        "backward": (lambda: backward.classify(log, k, a), lambda c: c.max_entries),
        "backward_parallel": (lambda: parallel_backward.classify(log, k, a, n), lambda c: c.max_entries),
    }
    out = []
    for name in methods or forms:
        run, entries = forms[name]
        began = time.time()
        c = run()
        c.hot.write.format("noop").mode("overwrite").save()
        took = time.time() - began
        deepest = min((s[1] for s in c.steps), default=begin)
        out.append((workload, setting, name, k, took, c.rows_read if c.steps else log.count(), entries(c), len(c.steps), end - deepest + 1, slices))
    return out


def depth_sweep(log: DataFrame, settings: dict[str, int], a: float) -> DataFrame:
    """setting, k, rounds, slices read of all, rows read, entries, contenders beyond k at the end, early: whether it ended early."""
    begin, end = extent(log)
    rows = []
    for name, k in settings.items():
        c = backward.classify(log, k, a)
        last = c.steps[-1]
        rows.append((name, k, len(c.steps), end - last[1] + 1, end - begin + 1, c.rows_read, c.max_entries, last[9], last[11]))
    return log.sparkSession.createDataFrame(rows, "setting string, k long, rounds int, slices_read long, slices long, rows_read long, entries long, overlap long, early boolean")


def classifiers(log: DataFrame, k: int, a: float, n: int) -> dict:
    """All five classifiers, ready to run on a log."""
    return {
        "forward": lambda: forward.classify(log, k, a),
        "forward_by_record": lambda: parallel_forward.by_record(log, k, a, n),
        "forward_by_slices": lambda: parallel_forward.by_slices(log, k, a, n),
        "backward": lambda: backward.classify(log, k, a),
        "backward_parallel": lambda: parallel_backward.classify(log, k, a, n),
    }


def hot_sets(log: DataFrame, setting: float, k: int, a: float, n: int) -> DataFrame:
    """setting, method, k, records, id_sum: size and a sum over the ids of the hot set that each classifier finds."""
    out = None
    for name, run in classifiers(log, k, a, n).items():
        ids = F.col("record_id") * (F.col("record_id") % 1009 + 1)
        one = run().hot.agg(F.count("*").alias("records"), F.sum(ids).alias("id_sum"))
        one = one.select(F.lit(float(setting)).alias("setting"), F.lit(name).alias("method"), F.lit(k).cast("long").alias("k"), "records", "id_sum")
        out = one if out is None else out.unionAll(one)
    return out


def timed(log: DataFrame, ks: list[int], a: float, n: int) -> DataFrame:
    """method, k, seconds, rows_read, entries: the log is stored first, each classifier runs to the end of its result."""
    log, rows = staged(log, "timed"), []
    total = log.count()
    for k in ks:
        for name, run in classifiers(log, k, a, n).items():
            began = time.time()
            c = run()
            c.hot.write.format("noop").mode("overwrite").save()
            rows.append((name, k, time.time() - began, c.rows_read or total, c.max_entries))
    return log.sparkSession.createDataFrame(rows, "method string, k long, seconds double, rows_read long, entries long")
