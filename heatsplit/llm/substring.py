"""Removal of repeated passages by level-wise doubling.

A word is removed if a window of ``window`` consecutive words covers it whose
sequence also starts earlier (in a smaller id, or earlier in the same text).

Levels: lengths window/4, window/2, window.  At a short length a window of full
length is represented by the smallest hash among its parts of that length, so
equal windows have equal representatives and about one part in eight is posted.
Only windows whose representative is repeated go on to twice the length; at full
length each window stands for itself.  Counts are made per task before they are
shuffled, and in the last level a task sends one place, its first, for each
window, so a passage that most texts share is one row a task.

Texts are read three times (first level, survivors, result) and are shuffled
once, to meet their removals.  The repeated representatives reach the survivors'
pass by broadcast up to MOST_SENT of them (8 bytes each), beyond that by a join.

Every row is judged by itself.  Where ids repeat (null counts as an id), rows are
numbered first in the order of their ids, null before all, then of their texts'
hashes; otherwise the id is the row's number.

Defined cases: null and short texts have no windows and keep all words; of equal
texts with one id the first keeps its words and the others lose them as any later
copy does; repeated passages inside one text are removed after their first
place; an empty table gives an empty result.  Only the id and text columns are
read.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import byte_hashes, byte_texts, grams, mix, rows, staged, unstage
from .packed import BLOBS, by_bucket, dealt, gathered, to_driver, unpack

WINDOW, LEVELS = 20, (5, 10)
MOST_SENT = 4_000_000
#: Hashes that a task holds before it sends what it has.
HELD = 1_000_000


def _slide(x: np.ndarray, n: int, best) -> np.ndarray:
    """best (minimum or maximum) of every n neighbours."""
    have = 1
    while have < n:
        step = min(have, n - have)
        x = best(x[:-step], x[step:])
        have += step
    return x


def representatives(hashes: np.ndarray, length: int, window: int) -> tuple[np.ndarray, np.ndarray]:
    """For each window the smallest hash among its parts of ``length``, and the hashes of the parts that represent any window."""
    if len(hashes) < window:
        return np.empty(0, np.uint64), np.empty(0, np.uint64)
    parts = grams(hashes, length)
    n = window - length + 1
    least = _slide(parts, n, np.minimum)
    padded = np.concatenate([np.zeros(n - 1, np.uint64), least, np.zeros(n - 1, np.uint64)])
    return least, parts[_slide(padded, n, np.maximum) == parts]


def _sent(each, parts: int):
    """Distinct hashes and how often (up to 2), dealt to buckets by hash."""
    h, n = np.unique(np.concatenate([np.empty(0, np.uint64), *each]), return_counts=True)
    yield from dealt((h % np.uint64(parts)).astype(np.int64), h, np.minimum(n, 2).astype(np.uint64))


def _hashes_of(batch, words: bool) -> list[np.ndarray]:
    """Word hashes of each row, of a text (column 1) or of a segment (column 2)."""
    if words:
        return [np.frombuffer(x, np.uint64) for x in batch.column(2).to_pylist()]
    known = byte_hashes()
    return [known.of(t.split()) if t else np.empty(0, np.uint64) for t in byte_texts(batch, 1)]


def _level(batches, length: int, window: int, words: bool, parts: int):
    held, size = [], 0
    for batch in rows(batches):
        for hashes in _hashes_of(batch, words):
            held.append(representatives(hashes, length, window)[1])
            size += len(held[-1])
        if size > HELD:
            yield from _sent(held, parts)
            held, size = [], 0
    yield from _sent(held, parts)


def _repeated(batches):
    """Of each bucket the hashes that occur twice or more, sorted."""
    for bucket, (h, n) in gathered(batches):
        order = np.argsort(h, kind="stable")
        h, n = h[order], n[order]
        first = np.flatnonzero(np.concatenate([[True], h[1:] != h[:-1]])) if len(h) else np.empty(0, np.int64)
        found = h[first][np.add.reduceat(n, first) > 1] if len(h) else h
        if len(found):
            yield from dealt(np.full(len(found), bucket), found)


def _runs(kept: np.ndarray) -> list[tuple[int, int]]:
    edge = np.flatnonzero(np.diff(np.concatenate([[False], kept, [False]]).astype(np.int8)))
    return list(zip(edge[::2].tolist(), edge[1::2].tolist()))


SEGMENTS = "doc_id long, place long, words binary"


def _segments(doc_id, base: int, hashes: np.ndarray, least: np.ndarray, repeated: np.ndarray, window: int):
    """Runs of words whose windows all have repeated representatives."""
    at = np.minimum(np.searchsorted(repeated, least), max(0, len(repeated) - 1))
    kept = repeated[at] == least if len(repeated) else np.zeros(len(least), bool)
    return [(doc_id, base + a, hashes[a : b + window - 1].tobytes()) for a, b in _runs(kept)]


def _segment_batch(found) -> pa.RecordBatch:
    cols = zip(*found) if found else ((), (), ())
    return pa.RecordBatch.from_arrays([pa.array(list(c), t) for c, t in zip(cols, (pa.int64(), pa.int64(), pa.binary()))], ["doc_id", "place", "words"])


def _cut(batch, repeated_of, length: int, window: int, words: bool):
    out, places = [], batch.column(1).to_pylist() if words else [0] * batch.num_rows
    for at, (doc, place, hashes) in enumerate(zip(batch.column(0).to_pylist(), places, _hashes_of(batch, words))):
        out += _segments(doc, place, hashes, representatives(hashes, length, window)[0], repeated_of(at), window)
    return _segment_batch(out)


def _survivors_sent(source: DataFrame, found: DataFrame, length: int, window: int) -> DataFrame:
    each = [c[0] for c in to_driver(found)]  # MOST_SENT hashes at most
    sent = source.sparkSession.sparkContext.broadcast(np.sort(np.concatenate([np.empty(0, np.uint64), *each])))
    words = source.columns[-1] == "words"

    def run(batches):
        repeated = sent.value
        for batch in rows(batches):
            yield _cut(batch, lambda at: repeated, length, window, words)

    return source.mapInArrow(run, SEGMENTS)


def _survivors_joined(source: DataFrame, found: DataFrame, length: int, window: int) -> DataFrame:
    """The same by a join on the representatives, for any number of them."""
    words = source.columns[-1] == "words"

    def posted(batches):
        for batch in rows(batches):
            hs = [np.unique(representatives(h, length, window)[0]) for h in _hashes_of(batch, words)]
            ids = np.repeat(np.arange(batch.num_rows), [len(h) for h in hs])
            flat = np.concatenate([np.empty(0, np.uint64), *hs])
            yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(ids)), pa.array(flat.view(np.int64))], ["id", "h"])

    def listed(batches):
        for batch in batches:
            for blob in batch.column(1).to_pylist():
                yield pa.RecordBatch.from_arrays([pa.array(unpack(blob)[0].view(np.int64))], ["h"])

    def run(batches):
        for batch in rows(batches):
            sets = batch.column(3).to_pylist()
            yield _cut(batch, lambda at: np.sort(np.array(sets[at], np.int64).view(np.uint64)), length, window, words)

    if not words:
        source = source.select("doc_id", "text", F.lit(0).cast("long").alias("place"))
    hashes = found.mapInArrow(listed, "h long")
    per = source.mapInArrow(posted, "id long, h long").join(hashes, "h", "left_semi").groupBy("id").agg(F.collect_set("h").alias("hs"))
    return source.join(per, source.doc_id.eqNullSafe(per.id)).select(*source.columns, "hs").mapInArrow(run, SEGMENTS)


def _size(found: DataFrame) -> int:
    """Hashes in a packed table."""

    def run(batches):
        for batch in batches:
            yield pa.RecordBatch.from_arrays([pa.array([len(unpack(x)[0]) for x in batch.column(1).to_pylist()], pa.int64())], ["n"])

    return found.mapInArrow(run, "n long").agg(F.sum("n")).first()[0] or 0


def _survivors(source: DataFrame, found: DataFrame, length: int, window: int, most: int) -> DataFrame:
    return (_survivors_sent if _size(found) <= most else _survivors_joined)(source, found, length, window)


_NULL = -(1 << 63)


def _numbered(slim: DataFrame) -> DataFrame:
    """(row, text, doc_id) of (doc_id, text): ``row`` is unique and in the order of ids."""
    if slim.groupBy("doc_id").agg(F.count("*").alias("rows")).where("rows > 1").isEmpty():
        return slim.select(F.coalesce("doc_id", F.lit(_NULL)).alias("row"), "text", "doc_id")
    parts = int(slim.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    keyed = slim.withColumn("hash", F.xxhash64("text")).withColumn("tie", F.monotonically_increasing_id())  # splits equal rows over ranges
    order = [F.asc_nulls_first("doc_id"), "hash", "tie"]
    ranged = keyed.repartitionByRange(parts, *order).sortWithinPartitions(*order)
    return staged(ranged.select(F.monotonically_increasing_id().alias("row"), "text", "doc_id"), "numbered")


def _last_level(batches, window: int, parts: int):
    """A task's windows.  The first place of each window goes to the window's bucket; later places are removals already and go
    to buckets below zero, spread by document."""

    def places(held):
        ids = np.concatenate([np.full(len(h), d, np.int64) for d, _, h in held])
        at = np.concatenate([p + np.arange(len(h), dtype=np.int64) for _, p, h in held])
        h = np.concatenate([h for _, _, h in held])
        order = np.lexsort((at, ids, h))
        dup = np.concatenate([[False], h[order][1:] == h[order][:-1]])
        for part, kind in ((np.sort(order[~dup]), 0), (np.sort(order[dup]), 1)):
            share = (h if kind == 0 else mix(ids.view(np.uint64)))[part] % np.uint64(parts)
            yield from dealt(share.astype(np.int64) if kind == 0 else -1 - share.astype(np.int64), h[part], ids[part].view(np.uint64), at[part].view(np.uint64))

    held, size = [], 0
    for batch in rows(batches, 4096):
        for d, p, x in zip(*(c.to_pylist() for c in batch.columns)):
            h = grams(np.frombuffer(x, np.uint64), window)
            held.append((d, p, h))
            size += len(h)
        if size > HELD:
            yield from places(held)
            held, size = [], 0
    if held:
        yield from places(held)


def _later(batches, parts: int):
    """Places of windows that start earlier elsewhere, dealt to buckets of documents."""
    for bucket, (h, ids, at) in gathered(batches):
        ids, at = ids.view(np.int64), at.view(np.int64)
        if bucket >= 0:
            order = np.lexsort((at, ids, h))
            order = order[np.concatenate([[False], h[order][1:] == h[order][:-1]])]
            ids, at = ids[order], at[order]
        order = np.lexsort((at, ids))
        ids, at = ids[order], at[order]
        if len(ids):
            yield from dealt((mix(ids.view(np.uint64)) % np.uint64(parts)).astype(np.int64), ids.view(np.uint64), at.view(np.uint64))


def _ranges(batches, window: int):
    """Merged word ranges to remove, a row per document."""
    for _, (ids, at) in gathered(batches):
        ids, at = ids.view(np.int64), at.view(np.int64)
        order = np.lexsort((at, ids))
        ids, at = ids[order], at[order]
        fresh = np.concatenate([[True], ids[1:] != ids[:-1]])
        first = np.flatnonzero(fresh | np.concatenate([[True], at[1:] > at[:-1] + window]))
        starts, ends = at[first], at[np.concatenate([first[1:] - 1, [len(at) - 1]])] + window
        doc = np.flatnonzero(fresh[first])
        offsets = pa.array(np.concatenate([doc, [len(first)]]).astype(np.int32))
        yield pa.RecordBatch.from_arrays([pa.array(ids[first][doc]), pa.ListArray.from_arrays(offsets, pa.array(starts)), pa.ListArray.from_arrays(offsets, pa.array(ends))], ["id", "starts", "ends"])


def removals(docs: DataFrame, window: int = WINDOW, levels: tuple[int, ...] = LEVELS, most: int = MOST_SENT) -> DataFrame:
    """id, starts, ends: merged ranges of words to remove from each row of (unique number, text) that has any."""
    parts = int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    source, earlier = docs, None
    for length in levels:
        words = source.columns[-1] == "words"
        sent = source.mapInArrow(lambda b, words=words, length=length: _level(b, length, window, words, parts), BLOBS)
        found = staged(by_bucket(sent, parts).mapInArrow(_repeated, BLOBS), "repeated")
        source = staged(_survivors(source, found, length, window, most), "segments")
        unstage(found)
        if earlier is not None:
            unstage(earlier)
        earlier = source
    places = source.mapInArrow(lambda b: _last_level(b, window, parts), BLOBS)
    later = by_bucket(places, parts).mapInArrow(lambda b: _later(b, parts), BLOBS)
    return by_bucket(later, parts).mapInArrow(lambda b: _ranges(b, window), "id long, starts array<long>, ends array<long>")


def _kept(words: list[bytes], starts, ends) -> list[bytes]:
    out, end = [], 0
    for a, b in zip(starts or (), ends or ()):
        out += words[end:a]
        end = b
    return out + words[end:]


def drop_repeats(docs: DataFrame, window: int = WINDOW, levels: tuple[int, ...] = LEVELS, id_col="doc_id", text_col="text", most: int = MOST_SENT) -> DataFrame:
    """doc_id, n_words, n_removed and the kept words joined by one space, for every row."""
    return _joined(docs, window, levels, id_col, text_col, most, False)


def digest(docs: DataFrame, window: int = WINDOW, levels: tuple[int, ...] = LEVELS, id_col="doc_id", text_col="text", most: int = MOST_SENT) -> DataFrame:
    """doc_id, n_words, n_removed and the SHA-256 of the kept words joined by one space."""
    return _joined(docs, window, levels, id_col, text_col, most, True)


def _joined(docs, window, levels, id_col, text_col, most, digested: bool) -> DataFrame:
    if any(not 0 < n < window for n in levels) or list(levels) != sorted(levels):
        raise ValueError("levels must be increasing lengths below the window")
    slim = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    name = "kept_sha256" if digested else "kept_text"

    def run(batches):
        for batch in rows(batches):
            n, removed, out = [], [], []
            for text, starts, ends in zip(byte_texts(batch, 1), *(batch.column(i).to_pylist() for i in (2, 3))):
                words = text.split() if text else []
                kept = _kept(words, starts, ends)
                n.append(len(words)), removed.append(len(words) - len(kept))
                joined = b" ".join(kept)
                out.append(hashlib.sha256(joined).hexdigest() if digested else joined.decode())
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(n, pa.int64()), pa.array(removed, pa.int64()), pa.array(out, pa.string())], ["doc_id", "n_words", "n_removed", name])

    slim = _numbered(slim)
    found = removals(slim.select(F.col("row").alias("doc_id"), "text"), window, levels, most)
    return slim.join(found, F.col("row") == F.col("id"), "left").select("doc_id", "text", "starts", "ends").mapInArrow(run, f"doc_id long, n_words long, n_removed long, {name} string")
