"""Online cache policies, simulated access by access.

A policy's state depends on every access before, so one simulation is one sequential pass for each (policy, capacity,
shard).  One shard is exact; more shards approximate a cache split by record hash, and scale with the log.  A pass holds the
policy's own state and one batch of the log, never the log."""

from __future__ import annotations

import functools
import hashlib
import heapq
from array import array
from collections import OrderedDict
from itertools import repeat

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..session import staged
from ..sources.workloads import coin
from .clock import with_sequence


class Policy:
    def replay(self, records, moves=None) -> int:
        """Hits of these accesses.  ``moves``: for each, whether queues move on a hit."""
        return sum(map(self.access, records, repeat(True) if moves is None else moves))


class Lru(Policy):
    """Evicts the record whose last access is oldest (``newest``: MRU evicts the youngest)."""

    def __init__(self, capacity: int, newest: bool = False):
        self.capacity, self.newest, self.held = capacity, newest, OrderedDict()

    def access(self, r, update: bool = True) -> bool:
        if r in self.held:
            if update:
                self.held.move_to_end(r)
            return True
        if len(self.held) >= self.capacity:
            self.held.popitem(last=self.newest)
        self.held[r] = True
        return False

    def replay(self, records, moves=None) -> int:
        held, move, evict, hits = self.held, self.held.move_to_end, self.held.popitem, 0
        for r, update in zip(records, repeat(True) if moves is None else moves):
            if r in held:
                hits += 1
                if update:
                    move(r)
            else:
                if len(held) >= self.capacity:
                    evict(last=self.newest)
                held[r] = True
        return hits

    def resident(self):
        return set(self.held)


class LruK(Policy):
    """Evicts the record whose k-th last access is oldest; records of fewer accesses go first, least recent first.

    Access times of evicted records are kept (``history``: at most so many of them); accesses within ``correlated`` ticks
    of the last one count as the same.

    Records have codes, and their last k access times lie in k arrays by code, newest first (0: none).  ``young`` has the
    residents of fewer accesses, ``heap`` one entry for each other resident: times only grow, so an entry that is too old
    moves down when it comes to the top, and the heap never has more entries than the cache."""

    def __init__(self, capacity: int, k: int = 2, history: int | None = None, correlated: int = 0):
        self.capacity, self.k, self.history, self.correlated = capacity, k, history, correlated
        self.codes, self.names, self.times, self.held = {}, [], [array("q") for _ in range(k)], bytearray()
        self.young, self.heap, self.gone, self.free = OrderedDict(), [], OrderedDict(), []
        self.now = self.residents = 0

    def _code(self, r) -> int:
        if self.free:
            i = self.free.pop()
            self.names[i] = r
        else:
            i = len(self.held)
            self.held.append(0)
            if self.history is not None:
                self.names.append(r)
            for t in self.times:
                t.append(0)
        self.codes[r] = i
        return i

    def _evict(self) -> None:
        kth = self.times[-1]
        if self.young:
            i, _ = self.young.popitem(last=False)
        else:
            while True:
                entry = self.heap[0]
                i = entry & 0xFFFFFFFF
                now = kth[i] << 32 | i
                if now == entry:
                    heapq.heappop(self.heap)
                    break
                heapq.heapreplace(self.heap, now)
        self.held[i] = 0
        self.residents -= 1
        if self.history is not None:
            self.gone[i] = True
            if len(self.gone) > self.history:
                old, _ = self.gone.popitem(last=False)
                del self.codes[self.names[old]]
                for t in self.times:
                    t[old] = 0
                self.free.append(old)

    def replay(self, records, moves=None) -> int:
        codes, held, young, heap, last, kth, correlated = self.codes, self.held, self.young, self.heap, self.times[0], self.times[-1], self.correlated
        shifts = [(self.times[j], self.times[j - 1]) for j in range(self.k - 1, 0, -1)]
        find, push, now, hits = codes.get, heapq.heappush, self.now, 0
        for at, r in enumerate(records):
            now += 1
            i = find(r)
            hit = i is not None and held[i]
            if hit:
                hits += 1
                if moves is not None and not moves[at]:
                    continue
            else:
                if self.residents >= self.capacity:
                    self._evict()
                    i = find(r)  # its times may just have been forgotten
                if i is None:
                    i = self._code(r)
                elif self.history is not None:
                    del self.gone[i]
                held[i] = 1
                self.residents += 1
            was_young = not kth[i]
            if not (correlated and last[i] and now - last[i] <= correlated):
                for older, newer in shifts:
                    older[i] = newer[i]
            last[i] = now
            if not kth[i]:
                young[i] = True
                young.move_to_end(i)
            elif was_young or not hit:
                if was_young and hit:
                    del young[i]
                push(heap, kth[i] << 32 | i)
        self.now = now
        return hits

    def access(self, r, update: bool = True) -> bool:
        return self.replay([r], [update]) > 0

    def resident(self):
        return {r for r, i in self.codes.items() if self.held[i]}


class Arc(Policy):
    """Two resident lists (seen once lately, seen more often), a ghost list behind each, and a target size for the first
    that ghost hits move."""

    def __init__(self, capacity: int):
        self.c, self.target = capacity, 0.0
        self.recent, self.often, self.ghost_recent, self.ghost_often = (OrderedDict() for _ in range(4))

    def _room(self, in_ghost_often: bool) -> None:
        n = len(self.recent)
        if n and (n > self.target or in_ghost_often and n == self.target):
            self.ghost_recent[self.recent.popitem(last=False)[0]] = True
        elif self.often:
            self.ghost_often[self.often.popitem(last=False)[0]] = True
        elif n:
            self.ghost_recent[self.recent.popitem(last=False)[0]] = True

    def access(self, r, update: bool = True) -> bool:
        return self.replay([r], [update]) > 0

    def replay(self, records, moves=None) -> int:
        recent, often, move, miss, hits = self.recent, self.often, self.often.move_to_end, self._miss, 0
        for r, update in zip(records, repeat(True) if moves is None else moves):
            if r in often:
                hits += 1
                if update:
                    move(r)
            elif r in recent:
                hits += 1
                if update:
                    del recent[r]
                    often[r] = True
            else:
                miss(r)
        return hits

    def _miss(self, r) -> None:
        in_recent, in_often = r in self.ghost_recent, r in self.ghost_often
        resident = len(self.recent) + len(self.often)
        if in_recent or in_often:
            a, b = len(self.ghost_recent), len(self.ghost_often)
            self.target = min(self.c, self.target + max(1, b / a)) if in_recent else max(0, self.target - max(1, a / b))
            if resident >= self.c:
                self._room(in_often)
            (self.ghost_recent if in_recent else self.ghost_often).pop(r)
            self.often[r] = True
            return
        if len(self.recent) + len(self.ghost_recent) >= self.c:
            if self.ghost_recent:
                self.ghost_recent.popitem(last=False)
                if resident >= self.c:
                    self._room(False)
            else:
                self.recent.popitem(last=False)
        else:
            if resident + len(self.ghost_recent) + len(self.ghost_often) >= 2 * self.c and self.ghost_often:
                self.ghost_often.popitem(last=False)
            if resident >= self.c:
                self._room(False)
        self.recent[r] = True

    def resident(self):
        return {*self.recent, *self.often}


POLICIES = {"lru": Lru, "mru": lambda c: Lru(c, newest=True), "lru2": LruK, "lru3": lambda c: LruK(c, 3), "arc": Arc}


def _coin(seed: str, seq: int, rate: float) -> bool:
    return rate >= 1 or int(hashlib.md5(f"{seed}:{seq}".encode()).hexdigest()[:8], 16) % 1_000_000 < int(rate * 1_000_000)


def run(policy: str, capacity: int, seqs, records, rate: float = 1.0, seed: str = "4", warmup: int = 0):
    """(accesses, hits, resident) of one simulation.  ``rate``: on a hit, queues move only with this probability; a miss always
    updates.  The first ``warmup`` accesses aren't counted."""
    cache, records = POLICIES[policy](max(1, capacity)), list(records)
    moves = None if rate >= 1 else [_coin(seed, s, rate) for s in seqs]
    cache.replay(records[:warmup], moves and moves[:warmup])
    hits = cache.replay(records[warmup:], moves and moves[warmup:])
    return max(0, len(records) - warmup), hits, cache.resident()


SIMULATED = "policy string, capacity long, rate double, shard int, accesses long, hits long"
#: Accesses in a row of a packed log: a batch of 10,000 rows that goes to Python stays under 100 MB for a log of any length.
SPAN = 1024


def packed(raw: DataFrame, shards: int = 1, rates: list[float] = ()) -> DataFrame:
    """shard, first, n, records, moves: the log in pieces of up to SPAN accesses in order of ``seq``, staged.  ``first`` is a
    piece's first ordinal, ``records`` its records as numbers of 4 or 8 bytes, ``moves`` a bit for each access and rate."""
    spark = raw.sparkSession
    ends = raw.agg(F.min("seq").alias("b"), F.max("seq").alias("e"), F.count("seq").alias("n")).first()
    width = max(1, ((ends["e"] - ends["b"] + 1) * SPAN) // ends["n"]) if ends["n"] else 1
    coins = [F.lit(True) if r >= 1 else coin("4", r) for r in rates]
    log = raw.select(F.pmod(F.xxhash64("record_id"), F.lit(shards)).cast("int").alias("shard"), F.col("seq").cast("long").alias("seq"), F.col("record_id").cast("long").alias("record_id"),
                     *(c.alias(f"move{j}") for j, c in enumerate(coins)), F.expr(f"seq div {width}").alias("piece"))
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))

    def cut(batches):
        for batch in batches:
            shard, seq, record, *flags, piece = (c.to_numpy(zero_copy_only=False) for c in batch.columns)
            if record.dtype.kind != "i":
                raise ValueError("a cache can't hold a null record")
            edges = np.flatnonzero((np.diff(piece) != 0) | (np.diff(shard) != 0)) + 1
            starts = [x for b, e in zip([0, *edges.tolist()], [*edges.tolist(), len(seq)]) for x in range(b, e, SPAN)] if len(seq) else []
            rows = []
            for b, e in zip(starts, [*starts[1:], len(seq)]):
                part = record[b:e]
                narrow = -(2**31) <= part.min() and part.max() < 2**31
                rows.append((shard[b], seq[b], e - b, part.astype("<i4" if narrow else "<i8").tobytes(), [np.packbits(f[b:e].astype(bool)).tobytes() for f in flags]))
            if rows:
                columns = zip([pa.int32(), pa.int64(), pa.int32(), pa.binary(), pa.list_(pa.binary())], zip(*rows))
                yield pa.RecordBatch.from_arrays([pa.array(x, t) for t, x in columns], ["shard", "first", "n", "records", "moves"])

    return staged(log.repartition(parts, "piece").sortWithinPartitions("shard", "seq").mapInArrow(cut, "shard int, first long, n int, records binary, moves array<binary>"), "packed")


def _in_order(log: DataFrame, shards: int) -> DataFrame:
    """Each shard's pieces in one task, in order.  Two partitions at least: a union of frames of a single partition may run them
    all in one task."""
    return log.repartition(max(2, shards), "shard").sortWithinPartitions("shard", "first")


def _pieces(batches, coins: int | None):
    """shard, records, moves of every piece; moves by the coin of this number."""
    for batch in batches:
        shard, _, n, records, moves = batch.columns
        for i, (s, m) in enumerate(zip(shard.to_pylist(), n.to_pylist())):
            blob = records[i].as_buffer()
            bits = None if coins is None else np.unpackbits(np.frombuffer(moves[i].values[coins].as_buffer(), np.uint8), count=m).tolist()
            yield s, np.frombuffer(blob, f"<i{blob.size // m}").tolist(), bits


def simulate(raw: DataFrame, policies: list[str], capacities: list[int], rates: list[float] = (1.0,), shards: int = 1, warmup: int = 0) -> DataFrame:
    """A row for each policy, capacity, rate and shard.  The log is packed and dealt to shards once; every setting is a task for
    each shard that reads it from there in order, so settings cost time and no disk."""
    rates = [float(r) for r in rates]
    dealt = _in_order(packed(raw, shards, rates), shards)

    def setting(policy: str, capacity: int, at: int) -> DataFrame:
        rate = rates[at]

        def one(batches):
            last = cache = None
            n = hits = 0
            found = []
            for shard, records, moves in _pieces(batches, None if rate >= 1 else at):
                if shard != last:
                    found += [(policy, capacity, rate, last, max(0, n - warmup), hits)] if cache else []
                    last, cache, n, hits = shard, POLICIES[policy](max(1, -(-capacity // shards))), 0, 0
                cold = min(len(records), max(0, warmup - n))
                if cold:
                    cache.replay(records[:cold], moves and moves[:cold])
                hits += cache.replay(records[cold:], moves and moves[cold:])
                n += len(records)
            if cache:
                found.append((policy, capacity, rate, last, max(0, n - warmup), hits))
                types = zip([pa.string(), pa.int64(), pa.float64(), pa.int32(), pa.int64(), pa.int64()], zip(*found))
                yield pa.RecordBatch.from_arrays([pa.array(x, t) for t, x in types], ["policy", "capacity", "rate", "of", "accesses", "hits"])

        # a new name for the shard, so that Spark takes the parts of the union for dealt out differently and runs them side by side
        return dealt.mapInArrow(one, SIMULATED.replace("shard", "of")).withColumnRenamed("of", "shard")

    settings = [setting(p, int(c), at) for p in policies for c in capacities for at in range(len(rates))]
    return functools.reduce(DataFrame.unionAll, settings) if settings else raw.sparkSession.createDataFrame([], SIMULATED)


def residents(raw: DataFrame, policy: str, capacity: int) -> DataFrame:
    """record_id of the records in the cache after the last access."""

    def one(batches):
        cache = None
        for _, records, _ in _pieces(batches, None):
            cache = cache or POLICIES[policy](max(1, capacity))
            cache.replay(records)
        if cache:
            yield pa.RecordBatch.from_arrays([pa.array(sorted(cache.resident()), pa.int64())], ["record_id"])

    return _in_order(packed(raw), 1).mapInArrow(one, "record_id long")


def lru_stack_distance(raw: DataFrame) -> DataFrame:
    """seq, record_id, distance: distinct records since the record's last access, itself included; null at a first access.  An
    LRU cache of K hits if distance <= K, so one pass serves all sizes.

    Exact and relational, in n log n rows.  Of the accesses between a record's last two, those whose own previous one lies in
    between too are repeats.  Such a pair of nested links differs first in one binary digit of its later ends: for every digit,
    links that agree above it are sorted by their earlier ends, and each link with a 1 counts those with a 0 before it.  Sorted
    ranges are counted in parallel; what a group of links counts in the ranges before is one number per range."""
    placed = with_sequence(raw.select(F.col("seq").alias("at"), "record_id"), ["at"])
    links = staged(placed.withColumn("prev", F.lag("seq").over(Window.partitionBy("record_id").orderBy("seq"))), "links")
    digits = max(1, links.count().bit_length())
    key = ["digit", "above", F.desc("prev")]
    levels = links.where("prev IS NOT NULL").select("seq", "prev", F.explode(F.sequence(F.lit(0), F.lit(digits - 1))).alias("digit")).select(
        "seq", "prev", "digit", F.expr("shiftright(seq, digit + 1)").alias("above"), (F.expr("shiftright(seq, digit)") % 2 == 0).alias("zero"))
    parts = int(raw.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    ranged = staged(levels.repartitionByRange(parts, *key).sortWithinPartitions(*key).withColumn("part", F.spark_partition_id()), "levels")
    ends = ranged.groupBy("part", "digit", "above").agg(F.count_if("zero").alias("n")).groupBy("part").agg(
        F.min(F.struct("digit", "above")).alias("first"), F.max(F.struct("digit", "above", "n")).alias("last"))
    carried, group, total = [F.lit(-1), F.struct(F.lit(0).alias("digit"), F.lit(0).cast("long").alias("above"), F.lit(0).cast("long").alias("n"))], None, 0
    for r in sorted(ends.collect(), key=lambda r: r["part"]):
        if total and group == tuple(r["first"]):
            carried += [F.lit(r["part"]), F.struct(F.lit(group[0]).alias("digit"), F.lit(group[1]).cast("long").alias("above"), F.lit(total).cast("long").alias("n"))]
        digit, above, n = r["last"]
        group, total = (digit, above), n + (total if group == (digit, above) else 0)
    before = F.try_element_at(F.create_map(*carried), F.col("part"))
    inside = F.sum(F.col("zero").cast("long")).over(Window.partitionBy("part", "digit", "above").orderBy(F.desc("prev")))
    earlier = F.when((before["digit"] == F.col("digit")) & (before["above"] == F.col("above")), before["n"]).otherwise(0)
    nested = ranged.withColumn("nested", inside + earlier).where("NOT zero").groupBy("seq").agg(F.sum("nested").alias("nested"))
    return links.join(nested, "seq", "left").select(F.col("at").alias("seq"), "record_id", (F.col("seq") - F.col("prev") - F.coalesce("nested", F.lit(0))).alias("distance"))


def _distances(seqs, records):
    """Fenwick tree over access positions, one mark for each record's last."""
    n = len(records)
    tree, last, out = [0] * (n + 1), {}, []
    for i, r in enumerate(records):
        p = last.get(r)
        if p is None:
            out.append(None)
        else:
            total, j = 0, i
            while j:
                total += tree[j]
                j &= j - 1
            j = p + 1
            while j:
                total -= tree[j]
                j &= j - 1
            out.append(total + 1)
            j = p + 1
            while j <= n:
                tree[j] -= 1
                j += j & -j
        j = i + 1
        while j <= n:
            tree[j] += 1
            j += j & -j
        last[r] = i
    return out


def stack_distance_sharded(raw: DataFrame, shards: int = 1) -> DataFrame:
    """seq, record_id, distance in n log n per shard; with several shards of records, distances are scaled up by their number
    (the published hash-sampling estimate)."""
    log = raw.select("seq", "record_id").withColumn("shard", F.pmod(F.xxhash64("record_id"), F.lit(shards)).cast("int"))

    def one(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("seq")
        found = _distances(pdf["seq"].tolist(), pdf["record_id"].tolist())
        return pd.DataFrame({"seq": pdf["seq"], "record_id": pdf["record_id"], "distance": pd.array([None if d is None else (d - 1) * shards + 1 for d in found], "Int64")})

    return log.groupBy("shard").applyInPandas(one, "seq long, record_id long, distance long")
