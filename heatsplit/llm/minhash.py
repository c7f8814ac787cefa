"""Near-duplicate documents by an inverted join on signature coordinates.

A document's set of distinct word shingles gets a MinHash signature.  Documents
with equal sets collapse to one representative first.  Representatives are
posted under (coordinate, value) pairs.  A pair above the match threshold must
share one of the k - t + 1 rarest values of either side, so only that prefix is
posted: the common, long lists are skipped.  Inside a list, members first link
to the list's smallest member; lists that are then one component are skipped,
and only members of different components have their collisions counted on whole
signatures, in blocks.  What passes attaches a document to the list's largest
component, it isn't a pair: the document visits that cluster's members, dealt to
chunks, and links are confirmed there on the full shingle sets.  So a group of
thousands of texts that are nearly similar enough makes rows for its texts, not
for its pairs.

The match threshold t is the largest at which a pair at the similarity limit is
missed with probability below MISS, so links are lost at about that rate.

Defined cases: texts without words (or null) have an empty set and link with
nothing; texts with fewer words than a shingle are one shingle; rows that share
an id are judged each by its own text; a row with a null id belongs to the group
of its text if a row with an id has the same set, else its component is null and
it is kept; an empty table gives an empty result.  Only the id and text columns
are read.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import ByteHashes, byte_hashes, byte_texts, grams, mix, rows, staged, unstage
from .components import components
from .packed import BLOBS, by_bucket, dealt, gathered

K, MISS = 96, 5e-8
#: Coordinates that are posted; collisions are counted on all K.
POSTED = 48
#: Last coordinates whose lowest bits, one 64-bit number, travel with a posting.
BITS = 64
#: Slots of the table that orders values by rarity; a byte each is broadcast, whatever the input.
SLOTS, RANGES = 1 << 23, 16
#: Lists in which a member meets the same smallest member before the two are confirmed first; the rest wait for the comparison.
STAR_LISTS = 5
#: Members of a list that are compared at once.
CHUNK = 256
#: Ids that are broadcast to fetch their sets; above it a shuffle join does.
MOST_SENT = 4_000_000

_MUL = mix(np.arange(1, K + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)) | np.uint64(1)
_ADD = mix(np.arange(K + 1, 2 * K + 1, dtype=np.uint64))


def least_matches(k: int, similarity: float, miss: float = MISS) -> int:
    """The largest t at which a pair of this similarity has fewer than t equal coordinates with probability below ``miss``."""
    tail, t = 0.0, 0
    while t < k:
        tail += math.comb(k, t) * similarity**t * (1 - similarity) ** (k - t)
        if tail >= miss:
            break
        t += 1
    return max(1, t)


def shingles(text: bytes | None, size: int, hashes: ByteHashes) -> np.ndarray:
    """Sorted hashes of the distinct shingles of a UTF-8 text."""
    words = text.lower().split() if text else []
    if not words:
        return np.empty(0, np.uint64)
    return np.unique(grams(hashes.of(words), min(size, len(words))))


def signature(found: np.ndarray) -> np.ndarray:
    out = np.full(K, 0xFFFFFFFF, np.uint32)
    for at in range(0, len(found), 4096):
        part = (found[None, at : at + 4096] * _MUL[:, None] + _ADD[:, None]) >> np.uint64(32)
        out = np.minimum(out, part.min(axis=1).astype(np.uint32))
    return out


def _nibbles(sig: np.ndarray) -> bytes:
    """The lowest four bits of each coordinate, two to a byte."""
    low = (sig & np.uint32(15)).astype(np.uint8)
    return (low[::2] | low[1::2] << 4).tobytes()


_ONES = np.uint64(0x1111111111111111)


def _equal_nibbles(rows_: np.ndarray, one: np.ndarray) -> np.ndarray:
    """How many of a row's nibbles equal those of ``one``, for each row of 64-bit words."""
    x = rows_ ^ one
    x |= x >> np.uint64(1)
    x |= x >> np.uint64(2)
    return 16 * rows_.shape[1] - np.bitwise_count(x & _ONES).sum(axis=1, dtype=np.int64)


def _digest(found: np.ndarray) -> tuple[int, int] | tuple[None, None]:
    """The set's digest as two signed numbers; none for the empty set."""
    if not len(found):
        return None, None
    key = xxhash.xxh3_128_digest(found.tobytes())
    return int.from_bytes(key[:8], "little", signed=True), int.from_bytes(key[8:], "little", signed=True)


def _signed(batches, size: int):
    hashes = byte_hashes()
    for batch in rows(batches):
        n, high, low, signatures, shorts, bits = [], [], [], [], [], []
        for text in byte_texts(batch, 1):
            found = shingles(text, size, hashes)
            n.append(len(found))
            key = _digest(found)
            high.append(key[0]), low.append(key[1])
            sig = signature(found) if len(found) else None
            signatures.append(None if sig is None else sig[:POSTED].tobytes())
            shorts.append(None if sig is None else _nibbles(sig))
            bits.append(None if sig is None else int(np.packbits((sig[-BITS:] & np.uint32(1)).astype(np.uint8)).view(np.int64)[0]))
        yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(n, pa.int64()), pa.array(high, pa.int64()), pa.array(low, pa.int64()), pa.array(signatures, pa.binary()), pa.array(shorts, pa.binary()), pa.array(bits, pa.int64())], ["doc_id", "n", "high", "low", "sig", "short", "bits"])


def _slots(batches):
    """A task's counts of the slots, dealt to ranges of slots."""

    def counted(held):
        slots, n = np.unique(np.concatenate([np.empty(0, np.uint64), *held]), return_counts=True)
        yield from dealt((slots // np.uint64(SLOTS // RANGES)).astype(np.int64), slots, n.astype(np.uint64))

    held, size = [], 0
    for batch in rows(batches, 4096):
        held.append(_keys(batch.column(0)).ravel() & np.uint64(SLOTS - 1))
        size += len(held[-1])
        if size > 2_000_000:
            yield from counted(held)
            held, size = [], 0
    yield from counted(held)


def _levels(batches):
    """Of each range, a byte for every slot: its count on a scale of sixteenths of the binary logarithm."""
    width = SLOTS // RANGES
    for bucket, (slots, counts) in gathered(batches):
        total = np.bincount(slots.astype(np.int64) - bucket * width, counts, width)
        levels = np.minimum(255, np.rint(16 * np.log2(1 + total))).astype(np.uint8)
        yield pa.RecordBatch.from_arrays([pa.array([bucket], pa.int32()), pa.array([levels.tobytes()], pa.binary())], ["bucket", "blob"])


def _keys(column: pa.Array) -> np.ndarray:
    """Hash of each (coordinate, value) of some signatures."""
    sig = np.frombuffer(b"".join(column.to_pylist()), np.uint32).reshape(-1, POSTED).astype(np.uint64)
    return mix(sig * np.uint64(POSTED) + np.arange(POSTED, dtype=np.uint64))


def _post(batches, sent, prefix: int):
    rarity = sent.value
    for batch in rows(batches, 4096):
        keys = _keys(batch.column(2))
        order = np.lexsort((keys, rarity[keys & np.uint64(SLOTS - 1)]), axis=1)[:, :prefix]
        keys = np.take_along_axis(keys, order, 1)
        node = np.repeat(batch.column(0).to_numpy(zero_copy_only=False), prefix)
        n = np.repeat(batch.column(1).to_numpy(zero_copy_only=False), prefix)
        bits = np.repeat(batch.column(3).to_numpy(zero_copy_only=False), prefix)
        yield pa.RecordBatch.from_arrays([pa.array(keys.ravel().view(np.int64)), pa.array(node, pa.int64()), pa.array(n, pa.int64()), pa.array(bits, pa.int64())], ["key", "node", "n", "bits"])


class _Homes:
    """Members that live in a chunk of a list, for comparing others with them.  Coordinates are compared by their lowest four
    bits, which finds every equal pair and few others."""

    def __init__(self, held, least: int, percent: int):
        self.comp, self.node, self.n, minor = (np.array(x) for x in list(zip(*held))[:4])
        self.minor = minor.astype(bool)
        self.sig = np.frombuffer(b"".join(x[4] for x in held), np.uint64).reshape(len(held), -1)
        self.least, self.percent = least, percent

    def near(self, comp: int, n: int, sig: np.ndarray) -> np.ndarray:
        """Places of the members of other components with enough collisions."""
        at = np.flatnonzero((self.comp != comp) & (100 * np.minimum(self.n, n) >= self.percent * np.maximum(self.n, n)))
        return at[_equal_nibbles(self.sig[at], sig) >= self.least] if len(at) else at


def _compare(batches, least: int, percent: int):
    """(document, major component of the list) for the candidates of each (key, chunk); rows arrive sorted by group, a chunk's
    own members before visitors.  Only the own members of one chunk are held."""
    held, homes, last, top, out = [], None, None, None, set()

    def met(node: int, at: np.ndarray, made: _Homes):
        if len(at):
            out.add((node, top))
            out.update((x, top) for x in made.node[at[made.minor[at]]].tolist())

    def settle():
        made = _Homes(held, least, percent) if held else None
        if made is not None and len(held) > 1:
            for i in np.flatnonzero(made.minor).tolist():
                met(int(made.node[i]), made.near(int(made.comp[i]), int(made.n[i]), made.sig[i]), made)
        return made

    for batch in rows(batches, 4096):
        for key, chunk, major, comp, node, n, minor, sig, own in zip(*(c.to_pylist() for c in batch.columns)):
            if (key, chunk) != last:
                if homes is None:
                    settle()
                held, homes, last, top = [], None, (key, chunk), major
            if own:
                held.append((comp, node, n, minor, sig))
            else:
                homes = homes or settle()
                if homes is not None:
                    met(node, homes.near(comp, n, np.frombuffer(sig, np.uint64)), homes)
        if len(out) > 50_000:
            yield _pairs_batch(out)
            out.clear()
    if homes is None:
        settle()
    yield _pairs_batch(out)


def _pairs_batch(found) -> pa.RecordBatch:
    a, b = zip(*found) if found else ((), ())
    return pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], ["a", "b"])


def _visit(batches, percent: int):
    """Exact links of visitors with the members that live in a chunk of a cluster, but only those that join components which
    earlier links of the chunk haven't joined: fewer than the chunk has members and visitors.  Only the members of one chunk are
    held."""
    last, held, flat, owner, sizes, comps, out, joined = None, [], None, None, None, None, [], {}

    def root(x: int) -> int:
        while (up := joined.get(x, x)) != x:
            joined[x] = x = joined.get(up, up)
        return x

    for batch in rows(batches):
        for cluster, chunk, comp, node, found, own in zip(*(c.to_pylist() for c in batch.columns)):
            if (cluster, chunk) != last:
                last, held, flat, joined = (cluster, chunk), [], None, {}
            if own:
                held.append((node, np.frombuffer(found, np.uint64), comp))
                continue
            if not held:
                continue
            if flat is None:
                flat, sizes = np.concatenate([x for _, x, _ in held]), np.array([len(x) for _, x, _ in held])
                owner, comps = np.repeat(np.arange(len(held)), sizes), np.array([c for _, _, c in held])
            mine = np.frombuffer(found, np.uint64)
            at = np.minimum(np.searchsorted(mine, flat), len(mine) - 1)
            both = np.bincount(owner[mine[at] == flat], minlength=len(held))
            link = np.flatnonzero((100 * both >= percent * (sizes + len(mine) - both)) & (comps != comp))
            for i in link[np.unique(comps[link], return_index=True)[1]].tolist() if len(link) else ():
                mine_, other = root(comp), root(int(comps[i]))
                if mine_ != other:
                    joined[mine_] = other
                    out.append((node, held[i][0]))
    yield _pairs_batch(out)


def _sets(placed: DataFrame, reps: DataFrame, docs: DataFrame, size: int) -> DataFrame:
    """``placed`` (node and other columns) with ``found``, the full shingle set of each node from a whole text that has it.  Rows
    go out from the scan of the texts, so that a set is shuffled once, to where it is compared."""
    names = placed.columns
    placed = staged(placed.join(reps, "node").select(*names, "rep"), "placed")
    placed = F.broadcast(placed) if placed.count() <= MOST_SENT else placed
    at = names.index("node")

    def sets(batches):
        hashes, last, found, key = byte_hashes(), None, b"", None
        for batch in rows(batches):
            out, keep = [], []
            for node, text in zip(batch.column(at).to_pylist(), byte_texts(batch, len(names))):
                if text != last:
                    some = shingles(text, size, hashes)
                    last, found, key = text, some.tobytes(), _digest(some)[0]
                out.append(found), keep.append(key == node)  # a repeated id has other texts too
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], pa.array(out, pa.binary())], [*names, "found"]).filter(pa.array(keep, pa.bool_()))

    schema = T.StructType([*[f for f in placed.schema.fields if f.name != "rep"], T.StructField("found", T.BinaryType())])
    return docs.join(placed, docs.doc_id == placed.rep).select(*names, "text").mapInArrow(sets, schema)


def _confirmed(pairs: DataFrame, reps: DataFrame, docs: DataFrame, size: int, percent: int, parts: int) -> DataFrame:
    """The pairs (a, b) whose full shingle sets have intersection / union of at least ``percent``.  b's set is sent to each chunk
    of its pairs, each a's to its own."""

    def similar(batches):
        last, centre = None, None
        for batch in rows(batches):
            out = []
            for b, chunk, node, own, x in zip(*(c.to_pylist() for c in batch.columns)):
                x = np.frombuffer(x, np.uint64)
                if own:
                    last, centre = (b, chunk), x
                elif (b, chunk) == last:
                    both = len(x) + len(centre) - len(np.union1d(x, centre))
                    if 100 * both >= percent * (len(x) + len(centre) - both):
                        out.append((node, b))
            yield _pairs_batch(out)

    of = pairs.groupBy("b").agg(F.ceil(F.count("*") / CHUNK).cast("int").alias("chunks"))
    guests = pairs.join(of, "b").select("b", F.pmod(F.xxhash64("a"), F.col("chunks")).cast("int").alias("chunk"), F.col("a").alias("node"), F.lit(False).alias("own"))
    homes = of.select("b", F.explode(F.sequence(F.lit(0), F.col("chunks") - 1)).alias("chunk"), F.col("b").alias("node"), F.lit(True).alias("own"))
    return _sets(guests.unionAll(homes), reps, docs, size).repartition(parts, "b", "chunk").sortWithinPartitions("b", "chunk", F.desc("own")).mapInArrow(similar, "a long, b long")


def _visited(need: DataFrame, member: DataFrame, reps: DataFrame, docs: DataFrame, size: int, percent: int, parts: int) -> DataFrame:
    """Links (a, b) inside clusters: a cluster is a component and the documents that ``need`` (document a, component b) attaches
    to it.  Its members are dealt to chunks and sent once; an attached document visits every chunk, so no pair is a row."""
    attached = need.select(F.col("a").alias("node"), F.col("b").alias("cluster")).join(member, "node")
    own = member.withColumnRenamed("component", "cluster").join(attached.select("cluster").distinct(), "cluster").select("cluster", "node", F.col("cluster").alias("component"))
    every = staged(own.withColumn("guest", F.lit(False)).unionByName(attached.withColumn("guest", F.lit(True)).select("cluster", "node", "component", "guest")), "clusters")
    chunks = every.groupBy("cluster").agg(F.ceil(F.count("*") / CHUNK).cast("int").alias("chunks"))
    placed = every.join(chunks, "cluster")
    homes = placed.select("cluster", F.pmod(F.xxhash64("node"), F.col("chunks")).cast("int").alias("chunk"), "component", "node", F.lit(True).alias("own"))
    guests = placed.where("guest").select("cluster", F.explode(F.sequence(F.lit(0), F.col("chunks") - 1)).alias("chunk"), "component", "node", F.lit(False).alias("own"))
    placed = homes.unionByName(guests).select("cluster", "chunk", "component", "node", "own")
    dealt_out = _sets(placed, reps, docs, size).select("cluster", "chunk", "component", "node", "found", "own")
    return dealt_out.repartition(parts, "cluster", "chunk").sortWithinPartitions("cluster", "chunk", F.desc("own")).mapInArrow(lambda b: _visit(b, percent), "a long, b long")


def near_duplicates(docs: DataFrame, size: int = 5, percent: int = 80, id_col="doc_id", text_col="text") -> DataFrame:
    """doc_id, n_shingles, component_id and kept for every row of ``docs``; links have 100 * intersection >= percent * union."""
    return _decided(docs, size, percent, id_col, text_col).select("doc_id", "n_shingles", "component_id", "kept")


def _decided(docs: DataFrame, size: int, percent: int, id_col, text_col) -> DataFrame:
    """near_duplicates with high and low, the digest of each row's set.  A node of the graph is a set, not an id: its number is
    ``high``, and ``rep`` is the smallest id that has it."""
    spark = docs.sparkSession
    slim = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    signed = staged(slim.mapInArrow(lambda b: _signed(b, size), "doc_id long, n long, high long, low long, sig binary, short binary, bits long"), "signatures")
    groups = signed.where("high IS NOT NULL").groupBy("high", "low").agg(F.min("doc_id").alias("rep"))
    nodes = signed.where("high IS NOT NULL").join(groups.where("rep IS NOT NULL"), ["high", "low"]).where("doc_id = rep").select(F.col("high").alias("node"), "rep", "n", "sig", "short", "bits").dropDuplicates(["node"])
    nodes = staged(nodes, "nodes")
    reps = nodes.select("node", "rep")

    least = least_matches(K, percent / 100)
    rarity = np.zeros((RANGES, SLOTS // RANGES), np.uint8)
    for r in by_bucket(nodes.select("sig").mapInArrow(_slots, BLOBS), RANGES).mapInArrow(_levels, BLOBS).collect():  # SLOTS bytes at most
        rarity[r["bucket"]] = np.frombuffer(r["blob"], np.uint8)
    rarity = rarity.ravel()
    sent = spark.sparkContext.broadcast(rarity)
    prefix = POSTED - least_matches(POSTED, percent / 100) + 1
    posted = nodes.select("node", "n", "sig", "bits").mapInArrow(lambda b: _post(b, sent, prefix), "key long, node long, n long, bits long")
    ratio = lambda x, y: 100 * F.least(x, y) >= percent * F.greatest(x, y)
    agree = least_matches(BITS, (1 + percent / 100) / 2)  # bits of unequal coordinates agree half the time
    lists = posted.groupBy("key").agg(F.min("node").alias("first"), F.count("*").alias("members"), F.min("n").alias("shortest"), F.max("n").alias("longest"), F.bit_xor("bits").alias("differ"))
    pair = ratio(F.col("shortest"), F.col("longest")) & (BITS - F.bit_count("differ") >= agree)
    lists = lists.where((F.col("members") > 2) | (F.col("members") == 2) & pair).select("key", "first", "members")
    posted = staged(posted.select("key", "node", "n").join(lists, "key"), "postings")

    stars = posted.where("node <> first").groupBy(F.col("node").alias("a"), F.col("first").alias("b")).agg(F.count("*").alias("lists")).where(F.col("lists") >= STAR_LISTS)
    sizes = nodes.select(F.col("node").alias("s"), F.col("n").alias("ns"))
    stars = stars.join(sizes.select(F.col("s").alias("a"), F.col("ns").alias("na")), "a").join(sizes.select(F.col("s").alias("b"), F.col("ns").alias("nb")), "b").where(ratio(F.col("na"), F.col("nb"))).select("a", "b")
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    linked = staged(_confirmed(staged(stars, "stars"), reps, slim, size, percent, parts), "links")
    first = staged(components(linked), "components")

    labelled = posted.select("key", "node", "n", "members").join(first, "node", "left").withColumn("component", F.coalesce("component", "node"))
    labelled = staged(labelled, "labelled")
    per = labelled.groupBy("key", "component").agg(F.count("*").alias("m"))
    mixed = per.groupBy("key").agg(F.max_by("component", F.struct("m", "component")).alias("major"), F.count("*").alias("kinds")).where("kinds > 1")
    listed = labelled.join(mixed, "key").select("key", "major", "component", "node", "n", "members")
    # long lists of one major component are one: a group of near copies has as many of them as its texts have values
    long = listed.where(F.col("members") > CHUNK).select(F.xxhash64("major", F.lit("lists")).alias("key"), "major", "component", "node", "n").distinct()
    long = staged(long, "long")
    long = long.join(long.groupBy("key").agg(F.count("*").alias("members")), "key").select(*listed.columns)
    listed = listed.where(F.col("members") <= CHUNK).unionAll(long)
    chunks = F.ceil(F.col("members") / CHUNK).cast("int")
    home = F.pmod(F.xxhash64("node"), chunks).cast("int")
    minor = F.col("component") != F.col("major")
    visits = F.when(minor, F.sequence(F.lit(0), chunks - 1)).otherwise(F.array(home))
    dealt_out = listed.select("key", "major", "component", "node", "n", minor.alias("minor"), home.alias("home"), F.explode(visits).alias("chunk"))
    dealt_out = dealt_out.join(nodes.select("node", "short"), "node").select("key", "chunk", "major", "component", "node", "n", "minor", "short", (F.col("home") == F.col("chunk")).alias("own"))
    need = dealt_out.repartition(parts, "key", "chunk").sortWithinPartitions("key", "chunk", F.desc("own")).mapInArrow(lambda b: _compare(b, least, percent), "a long, b long").distinct()
    need = staged(need, "candidates")
    member = nodes.select("node").join(first, "node", "left").select("node", F.coalesce("component", "node").alias("component"))
    crossing = _visited(need, member, reps, slim, size, percent, parts)
    label = first.select(F.col("node").alias("x"), F.col("component").alias("cx"))
    between = crossing.join(label, F.col("a") == F.col("x"), "left").withColumn("ca", F.coalesce("cx", "a")).drop("x", "cx").join(label, F.col("b") == F.col("x"), "left").withColumn("cb", F.coalesce("cx", "b"))
    between = staged(between, "between")
    second = components(between.select(F.col("ca").alias("a"), F.col("cb").alias("b")))

    last = second.select(F.col("node").alias("component"), F.col("component").alias("c2"))
    alone = between.select(F.col("a").alias("node"), F.col("ca").alias("component")).unionAll(between.select("b", "cb"))
    final = first.unionAll(alone).distinct().join(last, "component", "left").select("node", F.coalesce("c2", "component").alias("c"))
    final = staged(final, "final")
    least_id = final.join(reps, "node").groupBy("c").agg(F.min("rep").alias("component_id"))
    final = final.join(least_id, "c").select("node", "component_id")
    unstage(labelled), unstage(posted)
    return (
        signed.select("doc_id", "n", "high", "low").join(groups, ["high", "low"], "left").join(final.withColumnRenamed("node", "high"), "high", "left")
        .withColumn("component_id", F.coalesce("component_id", "rep", "doc_id"))
        .withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.col("component_id").isNull()))
        .select("doc_id", F.col("n").alias("n_shingles"), "component_id", "kept", "high", "low")
    )


def keep_one(docs: DataFrame, size: int = 5, percent: int = 80, id_col="doc_id", text_col="text") -> DataFrame:
    """The rows of ``docs`` that near_duplicates keeps; all columns as they were.  Of rows that share an id and a set one stays,
    and texts without words all do."""
    decided = staged(_decided(docs, size, percent, id_col, text_col), "decided")
    gone = decided.where("NOT kept")
    shared = decided.where("doc_id IS NOT NULL").groupBy("doc_id").agg(F.count("*").alias("rows")).where("rows > 1").select(F.col("doc_id").alias("an id of several"))
    ids = gone.where("doc_id IS NOT NULL").select(F.col("doc_id").alias("near duplicate")).distinct()
    sent = lambda x: F.broadcast(x) if x.count() <= MOST_SENT else x
    key = F.col(f"`{id_col}`").cast("long")
    if decided.where("doc_id IS NULL").isEmpty() and shared.isEmpty():
        ids = sent(ids)
        return docs.join(ids, key == ids["near duplicate"], "left_anti")
    shared = sent(shared)
    ids = sent(ids)
    plain = docs.where(key.isNotNull()).join(shared, key == shared["an id of several"], "left_anti").join(ids, key == ids["near duplicate"], "left_anti")
    rest = docs.where(key.isNull()).unionAll(docs.where(key.isNotNull()).join(shared, key == shared["an id of several"], "left_semi"))
    at, width = docs.columns.index(text_col), len(docs.columns)

    def digests(batches):
        hashes = byte_hashes()
        for batch in rows(batches):
            keys = [_digest(shingles(t, size, hashes)) for t in byte_texts(batch, at)]
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array([k[0] for k in keys], pa.int64()), pa.array([k[1] for k in keys], pa.int64())], names)

    names = [f"c{i}" for i in range(width)] + ["high", "low"]  # names of docs may clash with ours
    schema = T.StructType([T.StructField(n, f.dataType) for n, f in zip(names, [*docs.schema.fields, T.StructField("", T.LongType()), T.StructField("", T.LongType())])])
    told = rest.toDF(*names[:width]).mapInArrow(digests, schema)
    own = F.col(names[docs.columns.index(id_col)]).cast("long")
    out = gone.select(F.col("doc_id").alias("gone id"), F.col("high").alias("gone high"), F.col("low").alias("gone low")).distinct()
    told = told.join(out, own.eqNullSafe(F.col("gone id")) & (F.col("high") == F.col("gone high")) & (F.col("low") == F.col("gone low")), "left_anti")
    alone = told.where(own.isNull() | F.col("high").isNull())
    one = told.where(own.isNotNull() & F.col("high").isNotNull()).withColumn("an id", own).dropDuplicates(["an id", "high", "low"]).drop("an id")
    return plain.unionAll(alone.unionAll(one).select(*names[:width]).toDF(*docs.columns))
