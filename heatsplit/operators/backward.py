"""Classification from present to past with bounds, which may end early.

A driver loop reads the log newest first in chunks of whole slices.  The state is a table of records in contention; every
round adds a chunk to it, derives bounds, finds the k-th lower bound, drops what cannot be hot, and may prove that the
state is the hot set.  A log of ``logio.write_log`` is stored by buckets of slices, so that a chunk reads its own folders; slices
without any row are like any others."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Observation
from pyspark.sql import functions as F

from ..session import observed, staged, unstage
from ..sources import logio
from . import selection, smoothing
from .classification import Classification
from .clock import extent, presence

#: Bounds must differ by more than the rounding of the official order before they decide anything.
MARGIN = 1e-11


def gap(a: float, t: int, end: int, begin: int) -> float:
    """Upper less lower bound when all slices from ``t`` on have been read; 0 at the log's start."""
    return (1 - a) ** (end - t + 1) - (1 - a) ** (end - begin + 1)


def lower(est: Column, a: float, end: int, begin: int, initial: float = 1.0) -> Column:
    """No access before what has been read."""
    return est + F.lit(smoothing.tail(a, begin, end, initial))


def upper(est: Column, a: float, t: int, end: int, begin: int, initial: float = 1.0) -> Column:
    """An access in every slice before ``t``."""
    return lower(est, a, end, begin, initial) + F.lit(gap(a, t, end, begin))


def unseen_bound(a: float, t: int, end: int, begin: int, initial: float = 1.0) -> float:
    """Highest heat of a record without any access in the slices from ``t`` on; 0 when all slices have been read."""
    return smoothing.tail(a, begin, end, initial) + gap(a, t, end, begin) if t > begin else 0.0


def accept_slice(kth: float | None, a: float, end: int, form: str = "safe") -> int | None:
    """Records first met at this slice or an older one cannot reach the k-th lower bound.

    A record whose newest slice is t has heat of at most g^(end - t).  "safe": the floor of the exact slice (less the margin);
    "eq6_strict": the floor taken inside, as the last slice before it."""
    if kth is None or kth - MARGIN <= 0:
        return None
    exact = math.log(min(1.0, kth - MARGIN)) / math.log(1 - a)
    return math.floor(end - exact) if form == "safe" else end - math.floor(exact) - 1


def certified(in_state: int, k: int, kth: float | None, unseen: float, guard: bool = True) -> bool:
    """The state is the hot set: exactly k records are in contention and none that hasn't been met could join them."""
    return in_state == k and kth is not None and (not guard or unseen < kth - MARGIN)


def accumulate(state: DataFrame | None, chunk: DataFrame, a: float, end: int, accept: int | None, gate: bool = True) -> DataFrame:
    """State plus a chunk of distinct pairs.  The gate holds for records, not rows: one that is met in a slice newer than
    ``accept`` keeps its older rows of the chunk too."""
    new = chunk.groupBy("record_id").agg(F.sum(smoothing.weight(a, end)).alias("est"), F.max("slice").alias("newest"), F.lit(0).alias("known"))
    if state is not None:
        old = state.select("record_id", "est", F.lit(None).cast("long").alias("newest"), F.lit(1).alias("known"))
        new = old.unionByName(new).groupBy("record_id").agg(F.sum("est").alias("est"), F.max("newest").alias("newest"), F.max("known").alias("known"))
    if gate and accept is not None:
        new = new.where((F.col("known") == 1) | (F.col("newest") > accept))
    return new.select("record_id", "est")


def prune(state: DataFrame, kth: float | None, a: float, t: int, end: int, begin: int, initial: float = 1.0) -> DataFrame:
    """Without the records whose upper bound is clearly below the k-th lower bound."""
    return state if kth is None else state.where(upper(F.col("est"), a, t, end, begin, initial) >= kth - MARGIN)


def next_depth(depth: int, chunk: str | int, accept: int | None, end: int, first: int) -> int:
    """Slices to have read after the next round.  "predict" goes to the accept slice first, then doubles; "double" doubles;
    a number adds as many."""
    if isinstance(chunk, int):
        return depth + chunk
    if not depth:
        return first
    if chunk == "predict" and accept is not None and depth < end - accept:
        return end - accept
    return 2 * depth


def classify(log: DataFrame, k: int, a: float, chunk: str | int = "predict", initial: float = 1.0, first_depth: int | None = None, gate: bool = True, prune_state: bool = True, stop: bool = True, guard: bool = True, exact_heat: bool = False, max_rounds: int = 10_000) -> Classification:
    """The k hottest records of (record_id, slice); ``hot`` has record_id, lo and up, or exact heat after a second pass.

    ``gate``, ``prune_state``, ``stop`` and ``guard`` switch the optimisations off one by one."""
    smoothing.check_alpha(a)
    found = extent(log)
    empty = log.select("record_id", F.lit(0.0).alias("lo"), F.lit(0.0).alias("up")).limit(0)
    if found is None or k <= 0:
        return Classification(empty, k)
    begin, end = found
    if first_depth is None:
        first_depth = max(1, min(end - begin + 1, _first_depth(log, k, end)))
    state, kth, accept, depth, done, steps = None, None, None, 0, False, []
    while not done and len(steps) < max_rounds:
        deeper = min(end - begin + 1, next_depth(depth, chunk, accept, end, first_depth))
        t = end - deeper + 1
        piece = logio.slices(log, t, end - depth)
        seen = Observation()  # counts the chunk's rows while they are read
        pairs = presence(piece.observe(seen, F.count(F.lit(1)).alias("n")))
        before, held = held if steps else None, staged(accumulate(state, pairs, a, end, accept, gate), "state")
        unstage(before)
        got, entries = observed(seen, "n"), held.count()
        lows = held.select(lower(F.col("est"), a, end, begin, initial).alias("lo"))
        kth = selection.kth_largest(lows, "lo", k)
        accept = accept_slice(kth, a, end)
        unseen = unseen_bound(a, t, end, begin, initial)
        state = prune(held, kth, a, t, end, begin, initial)
        contenders = state.count()
        if not prune_state:
            state = held
        depth = deeper
        proved = stop and certified(contenders, k, kth, unseen, guard)
        done = proved or t == begin
        steps.append((len(steps) + 1, t, end, got, None, entries, contenders, kth, accept, contenders - k, unseen, proved))
    bounds = state.select("record_id", lower(F.col("est"), a, end, begin, initial).alias("lo"), upper(F.col("est"), a, end - depth + 1, end, begin, initial).alias("up"))
    if not steps[-1][-1]:  # the start of the log: bounds meet, ties go by id
        bounds = selection.top_k(bounds, k, "lo")
    elif not prune_state:
        bounds = bounds.where(F.col("up") >= kth - MARGIN)
    if exact_heat:
        chosen = log.join(bounds.select("record_id"), "record_id", "left_semi")
        bounds = smoothing.heat(chosen, a, end, begin, initial)
    return Classification(bounds, k, steps)


def _first_depth(log: DataFrame, k: int, end: int) -> int:
    """Slices that may hold k records: from the newest slices' number of records."""
    newest = log.where(F.col("slice") >= end - 7).agg(F.countDistinct("record_id").alias("u")).first()["u"]
    return max(8, math.ceil(1.5 * 8 * k / max(1, newest)))
