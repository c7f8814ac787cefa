"""Backward classification of n streams under one controller.

The log is split by record.  Each stream reports its share's lower bound and its counts; the controller searches a
threshold that exactly k lower bounds and exactly k upper bounds reach, telling streams to read further back where their
counts differ.  Only counts and thresholds reach the driver.

Every stream has a depth of its own.  A threshold that k lower bounds reach stays one whatever is read later, so records
whose upper bound is below it leave the table, and records first met where they can no longer reach it never enter.

The search ends: between two commands to read on, an interval of thresholds shrinks at every probe down to RESOLUTION, and
reading on doubles depths up to the log's start, where bounds are exact and ties at k go by id."""

from __future__ import annotations

import math
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, Observation
from pyspark.sql import functions as F

from ..session import observed, staged, unstage
from ..sources import logio
from . import selection, smoothing
from .backward import MARGIN, _first_depth, accept_slice, accumulate, gap, lower, unseen_bound
from .classification import Classification
from .clock import extent, presence

#: Thresholds nearer than this aren't told apart; it is below the rounding of the official order.
RESOLUTION = 1e-12
POLICIES = ("steps", "bisect", "grid")


@dataclass
class ThresholdSearch:
    """The controller's choice of thresholds.

    ``reports``: the streams' lower bounds at their share.  "steps" starts at the (lower) median, walks the sorted reports,
    and once the count has passed k from one side to the other goes half-way between the last two on either side.  "bisect"
    halves from the start.  "grid" asks for ``width`` thresholds between the ends in each pass over the tables."""

    reports: list[float]
    k: int
    top: float = 1.0
    policy: str = "steps"
    width: int = 31
    q: float = field(init=False)
    low_q: float | None = None  # at least k lower bounds: so for good
    high_q: float | None = None  # fewer than k

    def __post_init__(self):
        if self.policy not in POLICIES:
            raise ValueError(f"policy must be one of {POLICIES}")
        self.reports = sorted(self.reports)
        self.q = self.reports[(len(self.reports) - 1) // 2]

    def ends(self) -> tuple[float, float]:
        return self.low_q if self.low_q is not None else 0.0, self.high_q if self.high_q is not None else self.top

    def ask(self) -> list[float]:
        """Thresholds of the next ReportCounts, ascending."""
        if self.policy != "grid":
            return [self.q]
        a, b = self.ends()
        inner = {a + (b - a) * i / (self.width + 1) for i in range(1, self.width + 1)} | {r for r in self.reports if a < r < b}
        return sorted({a, b} | inner)

    def done(self, low: int, up: int) -> bool:
        return low == self.k and up == self.k

    def next(self, low: int) -> float:
        """After a reply with ``low`` lower bounds at or above q; with exactly k only tightening helps, so q stays."""
        if low == self.k:
            self.low_q = self.q if self.low_q is None else max(self.low_q, self.q)
            return self.q
        if low > self.k:
            self.low_q = self.q if self.low_q is None else max(self.low_q, self.q)
            if self.high_q is not None and self.high_q <= self.low_q:
                self.high_q = None
            beyond, step = self.high_q, min((r for r in self.reports if r > self.q), default=self.top)
        else:
            self.high_q = self.q if self.high_q is None else min(self.high_q, self.q)
            beyond, step = self.low_q, max((r for r in self.reports if r < self.q), default=0.0)
        if self.policy == "bisect":
            beyond = sum(self.ends()) - self.q if beyond is None else beyond
        self.q = (self.q + beyond) / 2 if beyond is not None else step
        return self.q

    def tell(self, replies: list[tuple[float, int, int]]) -> str:
        """After (threshold, low, up) for all that ``ask`` gave: "found" (at q), "probe" or "tighten"."""
        if self.policy != "grid":
            ((q, low, up),) = replies
            if self.done(low, up):
                return "found"
            self.next(low)
            return "tighten" if low != up or low == self.k or self.stuck or q == 0.0 and low < self.k else "probe"
        enough = [r for r in replies if r[1] >= self.k]
        if not enough:
            return "tighten"  # fewer than k records have been met
        self.low_q, _, up = max(enough)
        self.q = self.low_q
        if up == self.k:
            return "found"
        fewer = [r for r in replies if r[1] < self.k]
        if not fewer:
            self.high_q = None
            return "tighten"
        self.high_q, _, up = min(fewer)
        return "tighten" if up > self.k or self.stuck else "probe"

    def tightened(self, growth: float, met: float) -> None:
        """Streams have read on: lower bounds grew by at most ``growth``, and records that are new have at most ``met``."""
        if self.high_q is not None:
            high = max(self.high_q + growth, math.nextafter(met, math.inf)) + RESOLUTION
            self.high_q = high if high < self.top else None

    @property
    def stuck(self) -> bool:
        """Nothing is left between the ends: records tie at k as far as their bounds are known."""
        a, b = self.ends()
        return b - a <= RESOLUTION or self.low_q is not None and self.high_q is not None and not a < self.q < b and self.policy != "grid"


class Streams:
    """The workers: a state table with a stream number, and the log they read back in."""

    def __init__(self, log: DataFrame, a: float, n: int, begin: int, end: int, initial: float, gate: bool = True, prune: bool = True):
        self.log, self.a, self.n, self.begin, self.end, self.initial = logio.route(log, n), a, n, begin, end, initial
        self.gate, self.prune = gate, prune
        self.state, self.depths, self.floor = None, [0] * n, None
        self.steps, self.messages = [], []

    @property
    def span(self) -> int:
        return self.end - self.begin + 1

    @property
    def exhausted(self) -> bool:
        return min(self.depths) >= self.span

    @property
    def probes(self) -> int:
        return sum(m[0] == "ReportCounts" for m in self.messages)

    @property
    def tightens(self) -> int:
        return len(self.steps)

    def unseen(self, stream: int) -> float:
        """Highest heat of a record of the stream that hasn't been met."""
        return unseen_bound(self.a, self.end - self.depths[stream] + 1, self.end, self.begin, self.initial)

    def uncovered(self, q: float) -> list[int]:
        """Streams in which a record that hasn't been met could reach q."""
        return [s for s in range(self.n) if self.depths[s] < self.span and self.unseen(s) >= q - MARGIN]

    def _gap(self, stream: int) -> float:
        return gap(self.a, self.end - self.depths[stream] + 1, self.end, self.begin)

    def tighten(self, streams: list[int] | None = None, depth: int | None = None) -> tuple[float, float]:
        """The streams (default: all) read back to ``depth`` slices, or twice as far as now.  Gives the most by which a lower
        bound can have grown, and the most that a newly met record can have."""
        chosen = [s for s in (range(self.n) if streams is None else streams) if self.depths[s] < self.span]
        if not chosen:
            return 0.0, 0.0
        old, growth, met = list(self.depths), max(map(self._gap, chosen)), max(map(self.unseen, chosen))
        for s in chosen:
            self.depths[s] = min(self.span, max(depth or 2 * old[s], old[s] + 1))
        moves: dict[tuple[int, int], list[int]] = {}
        for s in chosen:
            moves.setdefault((old[s], self.depths[s]), []).append(s)
        chunk = logio.slices(self.log, self.end - max(self.depths[s] for s in chosen) + 1, self.end - min(old[s] for s in chosen))
        if len(moves) > 1 or len(chosen) < self.n:
            part = F.lit(False)
            for (before, after), who in moves.items():
                part = part | (F.col("stream_id").isin(who) & F.col("slice").between(self.end - after + 1, self.end - before))
            chunk = chunk.where(part)
        seen = Observation()
        pairs = presence(chunk.observe(seen, F.count(F.lit(1)).alias("n")))
        accept = accept_slice(self.floor, self.a, self.end)
        known = self._contenders(old)
        before, self.state = self.state, staged(accumulate(known, pairs, self.a, self.end, accept, self.gate), "streams")
        unstage(before)
        entries = self.state.count()
        at = len(self.steps) + 1
        self.steps.append((at, self.end - max(self.depths) + 1, self.end, observed(seen, "n"), None, entries, entries, self.floor, accept, None, max(map(self.unseen, range(self.n))), False))
        self.messages.append(("TightenBounds", len(chosen), 0, None, None, None))
        return growth, met

    def _bounds(self, depths: list[int]) -> tuple[Column, Column]:
        lo = lower(F.col("est"), self.a, self.end, self.begin, self.initial)
        gaps = [gap(self.a, self.end - d + 1, self.end, self.begin) for d in depths]
        if len(set(gaps)) == 1:
            return lo, lo + F.lit(gaps[0])
        return lo, lo + F.element_at(F.array(*map(F.lit, gaps)), F.col("stream_id") + 1)

    def _contenders(self, depths: list[int]) -> DataFrame | None:
        """The state without what cannot reach the floor."""
        if self.state is None or self.floor is None or not self.prune:
            return self.state
        return logio.route(self.state, self.n).where(self._bounds(depths)[1] >= self.floor - MARGIN).select("record_id", "est")

    def bounds(self) -> DataFrame:
        lo, up = self._bounds(self.depths)
        return logio.route(self.state, self.n).select("record_id", "stream_id", lo.alias("lo"), up.alias("up"))

    def reports(self, share: int) -> list[tuple[float, int, int]]:
        """Of each stream (lower bound of its share-th record, lower bounds at or above it, upper bounds at or above it); 0 and
        all for a stream with fewer records."""
        b = self.bounds()
        kth = selection.kth_largest_by_group(b, "stream_id", "lo", share)
        at = F.element_at(F.array(*(F.lit(kth.get(s, 0.0)) for s in range(self.n))), F.col("stream_id") + 1)
        found = b.groupBy("stream_id").agg(F.count_if(F.col("lo") >= at).alias("low"), F.count_if(F.col("up") >= at - MARGIN).alias("up")).collect()
        counts = {r["stream_id"]: (r["low"], r["up"]) for r in found}
        self.messages.append(("Initialization", self.n, 0, None, None, None))
        return [(kth.get(s, 0.0), *counts.get(s, (0, 0))) for s in range(self.n)]

    def counts(self, thresholds: list[float]) -> tuple[list[tuple[int, int]], list[list[int]]]:
        """(lower bounds, upper bounds) at or above each threshold over all streams, and for each the streams whose two counts
        differ; one pass."""
        lo, up = F.col("lo"), F.col("up")
        rows = self.bounds().groupBy("stream_id").agg(*(c for i, q in enumerate(thresholds) for c in (F.count_if(lo >= q).alias(f"l{i}"), F.count_if(up >= q - MARGIN).alias(f"u{i}")))).collect()
        total = [(sum(r[f"l{i}"] for r in rows), sum(r[f"u{i}"] for r in rows)) for i in range(len(thresholds))]
        return total, [sorted(r["stream_id"] for r in rows if r[f"l{i}"] != r[f"u{i}"]) for i in range(len(thresholds))]

    def raise_floor(self, q: float | None) -> None:
        """At least k lower bounds reach q."""
        if q is not None and q > 0 and (self.floor is None or q > self.floor):
            self.floor = q


def initialise(log: DataFrame, k: int, a: float, n: int, initial: float = 1.0, first_depth: int | None = None, **options) -> tuple[Streams, list[tuple[float, int, int]]]:
    """Read back until every stream can report its share and has met all records that may reach its bound."""
    begin, end = extent(log)
    share = math.ceil(k / n)
    streams = Streams(log, a, n, begin, end, initial, **options)
    streams.tighten(depth=first_depth or min(end - begin + 1, _first_depth(log, k, end)))
    while True:
        reports = streams.reports(share)
        streams.raise_floor(min(r[0] for r in reports))
        short = [s for s in range(n) if streams.depths[s] < streams.span and (reports[s][0] <= 0 or streams.unseen(s) >= reports[s][0] - MARGIN)]
        if not short:
            return streams, reports
        streams.tighten(short)


def run_search(streams, search: ThresholdSearch) -> bool:
    """Probe and read back until a threshold separates k records; False if the log's start is reached before."""
    while not streams.exhausted:
        asked = search.ask()
        if search.policy != "grid":
            far = streams.uncovered(search.q)
            if far:
                search.tightened(*streams.tighten(far))
                continue
        totals, loose = streams.counts(asked)
        said = search.tell([(q, *t) for q, t in zip(asked, totals)])
        streams.messages.append(("ReportCounts", streams.n, len(asked), search.q, *totals[asked.index(search.q) if search.q in asked else 0]))
        streams.raise_floor(search.low_q)
        far = streams.uncovered(search.q) if said == "found" else []
        if said == "found" and not far:
            return True
        if said != "probe":
            at = asked.index(search.q) if search.q in asked else 0
            search.tightened(*streams.tighten(far or [s for s in loose[at] if streams.depths[s] < streams.span] or None))
    return False


def classify(log: DataFrame, k: int, a: float, n: int = 8, initial: float = 1.0, first_depth: int | None = None, policy: str = "grid", gate: bool = True, prune: bool = True) -> Classification:
    """The k hottest records of (record_id, slice), by a search over all streams; ``hot`` has record_id, lo and up."""
    smoothing.check_alpha(a)
    if k <= 0 or extent(log) is None:
        return Classification(log.select("record_id", F.lit(0.0).alias("lo"), F.lit(0.0).alias("up")).limit(0), k)
    streams, reports = initialise(log, k, a, n, initial, first_depth, gate=gate, prune=prune)
    search = ThresholdSearch([r[0] for r in reports], k, top=1.0 + smoothing.tail(a, streams.begin, streams.end, initial), policy=policy)
    separated = run_search(streams, search)
    bounds = streams.bounds().drop("stream_id")
    hot = bounds.where(F.col("up") >= search.q - MARGIN) if separated else selection.top_k(bounds, k, "lo")  # exact bounds, ties go by id
    streams.messages.append(("Finalize", n, 1, search.q if separated else None, k if separated else None, k if separated else None))
    result = Classification(hot, k, streams.steps, streams.messages)
    result.probes, result.tightens, result.threshold = streams.probes, streams.tightens, search.q
    return result
