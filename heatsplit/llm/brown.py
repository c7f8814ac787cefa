"""Class-based bigram scores: exchange clustering and smoothed class transitions.

The most frequent words are clustering units of their own, and at first every
other word belongs to a unit for its ending.  The exchange algorithm moves
units between classes while the likelihood of the class bigrams grows.  Then
each other word of LEAST_COUNT occurrences or more is exchanged against these
classes by the counts of its neighbours' classes, in one pass over all texts;
only rarer words keep the class of their ending.  Class bigrams are counted
again with the final classes.  A text's score is the sum of log10 P(class | class before) + log10 P(word | class).

Texts are cut into words and hashed once: a staged table holds chunks of
documents as codes of the chunk's distinct words, and every pass reads that.  A
chunk is closed after the 128 documents that bring it to CHUNK tokens.

Counts cover all training texts.  The model that is broadcast has class tables,
a hash and a class for each word of LEAST_COUNT occurrences, and the counts of
the FREQUENT most frequent words; the counts of all other words meet the
documents in a shuffle join.

Defined cases: null text is empty and is scored as one end; words that training
lacks get the smoothed share of the unseen; repeated rows are scored each; an
empty table gives an empty result, and without training texts all scores come
from the smoothing alone.  Only the id and text columns are read.
"""

from __future__ import annotations

import functools
import math
from array import array
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import CACHE_ENTRIES, byte_texts, id_fold, rows, staged
from .packed import BLOBS, by_bucket, dealt, gathered, to_driver

#: Words with units of their own, units for endings, classes, sweeps, words whose counts are broadcast.
OWN, ENDINGS, CLASSES, SWEEPS, FREQUENT = 1024, 512, 64, 8, 1 << 18
#: Occurrences from which a word without a unit is placed in a class by its neighbours.
LEAST_COUNT = 10
HALF, TRANSITION_WEIGHT = 0.5, 5.0
#: Hash that stands for the end of a text.
END = xxhash.xxh3_64_intdigest(b"\x00end of text")
HELD = 2_000_000
#: Tokens of a chunk, and words whose gains are computed together.
CHUNK, TOGETHER = 1 << 15, 256
#: Chunks are large values, so the writer looks at sizes after each one, and a reader holds 8 MB of them.
LARGE_VALUES = {"parquet.page.size.row.check.min": "1", "parquet.block.size": str(8 << 20), "parquet.enable.dictionary": "false"}


def ending(word: bytes) -> int:
    """Unit of a word by its last three bytes."""
    return xxhash.xxh3_64_intdigest(word.rstrip(b".,;:!?")[-3:]) % ENDINGS


class Words(dict):
    """word (UTF-8) -> place in ``hashes`` and ``endings``; place 0 is the end, which the
    empty word stands for."""

    def __init__(self):
        super().__init__()
        self.empty()

    def empty(self) -> None:
        """No place given before holds any longer."""
        self.clear()
        self[b""] = 0
        self.hashes, self.endings = array("Q", [END]), array("H", [0])

    def __missing__(self, word: bytes) -> int:
        at = self[word] = len(self.hashes)
        self.hashes.append(xxhash.xxh3_64_intdigest(word))
        self.endings.append(ending(word))
        return at

    def tokens(self, texts: list[bytes | None]) -> tuple[np.ndarray, np.ndarray]:
        """Places of the words of all texts, an end after each text, and how many each text has."""
        found = []
        for t in texts:
            cut = t.lower().split() if t else []
            cut.append(b"")
            found.append(np.fromiter(map(self.__getitem__, cut), np.int64, len(cut)))
        return np.concatenate(found), np.fromiter(map(len, found), np.int64, len(found))


@functools.cache
def known_words() -> Words:
    """One for each Python worker, kept from task to task."""
    return Words()


ENCODED = "row binary, doc_id binary, known_id binary, sizes binary, trained long, hashes binary, endings binary, codes binary"


def _chunk(words: Words, held: list[tuple]) -> pa.RecordBatch:
    """One row of ENCODED.  Training documents come first and have ``trained`` tokens; distinct words are sorted by hash."""
    row, doc, known, train, places, sizes = map(np.concatenate, zip(*held))
    of_train = np.repeat(train, sizes)
    order = np.argsort(~train, kind="stable")
    places = np.concatenate([places[of_train], places[~of_train]])
    used = np.zeros(len(words.hashes), bool)
    used[places] = True
    used = np.flatnonzero(used)
    hashes = np.array(words.hashes, np.uint64)[used]
    by_hash = np.argsort(hashes)
    used, hashes = used[by_hash], hashes[by_hash]
    code = np.zeros(len(words.hashes), np.uint32)
    code[used] = np.arange(len(used))
    codes = code[places].astype(np.uint16 if len(used) <= 1 << 16 else np.uint32)
    blobs = (row[order], doc[order], known[order], sizes[order], int(of_train.sum()), hashes, np.array(words.endings, np.uint16)[used], codes)
    return pa.RecordBatch.from_arrays([pa.array([b if isinstance(b, int) else b.tobytes()]) for b in blobs], [x.split()[0] for x in ENCODED.split(", ")])


def _encode(batches):
    words, held, size = known_words(), [], 0
    for batch in rows(batches, 128):
        places, sizes = words.tokens(byte_texts(batch, 2))
        doc = batch.column(1)
        flat = lambda column, kind: column.to_numpy(zero_copy_only=False).astype(kind)
        held.append((flat(batch.column(0), np.int64), flat(doc.fill_null(0), np.int64), flat(doc.is_valid(), bool), flat(batch.column(3), bool), places, sizes))
        size += len(places)
        if size > CHUNK or len(words.hashes) > CACHE_ENTRIES:
            yield _chunk(words, held)
            held, size = [], 0
        if len(words.hashes) > CACHE_ENTRIES:
            words.empty()
    if held:
        yield _chunk(words, held)


def encoded(docs: DataFrame) -> DataFrame:
    """(doc_id, text, train) as chunks of word codes, staged."""
    numbered = docs.select(F.monotonically_increasing_id().alias("row"), "doc_id", "text", "train")
    return staged(numbered.mapInArrow(_encode, ENCODED), "encoded", **LARGE_VALUES)


WORDS = ("trained", "hashes", "endings", "codes")


def chunks(batches) -> Iterator[tuple]:
    """trained, hashes, endings and codes of each chunk, then its other columns as arrays."""
    for batch in batches:
        at = [batch.schema.get_field_index(x) for x in (*WORDS, "row", "doc_id", "known_id", "sizes")]
        for i in range(batch.num_rows):
            trained, hashes, endings, *blobs = (batch.column(c)[i].as_py() if c >= 0 else b"" for c in at)
            hashes, endings = np.frombuffer(hashes, np.uint64), np.frombuffer(endings, np.uint16).astype(np.int64)
            kinds = (np.uint16 if len(hashes) <= 1 << 16 else np.uint32, np.int64, np.int64, bool, np.int64)
            yield trained, hashes, endings, *(np.frombuffer(b, k) for b, k in zip(blobs, kinds))


def _count(batches):
    held, size = [], 0

    def counted():
        hashes, endings, n = map(np.concatenate, zip(*held))
        hashes, first, at = np.unique(hashes, return_index=True, return_inverse=True)
        return pa.RecordBatch.from_arrays([pa.array(hashes.view(np.int64)), pa.array(endings[first]), pa.array(np.bincount(at, n).astype(np.int64))], ["h", "ending", "n"])

    for trained, hashes, endings, codes, *_ in chunks(batches):
        n = np.bincount(codes[:trained], minlength=len(hashes))
        used = np.flatnonzero(n)
        held.append((hashes[used], endings[used], n[used]))
        size += len(used)
        if size > HELD // 4:
            yield counted()
            held, size = [], 0
    if held:
        yield counted()


def word_counts(texts: DataFrame) -> DataFrame:
    """h, ending, c: the counts of all words (and of ends) of the training texts of ``encoded``."""
    return texts.select(*WORDS).mapInArrow(_count, "h long, ending long, n long").groupBy("h").agg(F.first("ending").alias("ending"), F.sum("n").alias("c"))


class Units:
    """hash, ending -> unit: 0 the end, then the own words, then endings."""

    def __init__(self, own: np.ndarray):
        self.own = np.sort(own)
        self.size = 1 + len(own) + ENDINGS

    def of(self, hashes: np.ndarray, endings: np.ndarray) -> np.ndarray:
        at = np.minimum(np.searchsorted(self.own, hashes), max(0, len(self.own) - 1))
        found = self.own[at] == hashes if len(self.own) else np.zeros(len(hashes), bool)
        return np.where(hashes == np.uint64(END), 0, np.where(found, 1 + at, 1 + len(self.own) + endings))


def _pairs(batches, units: Units, label: np.ndarray, size: int, parts: int):
    """Counts of neighbouring labels of units, dealt to buckets by the first label."""
    total = np.zeros(size * size, np.uint32)
    for trained, hashes, endings, codes, *_ in chunks(batches):
        u = label[units.of(hashes, endings)][codes[:trained]]
        # an end comes before each text's first word, and texts follow one another
        np.add.at(total, np.concatenate([label[:1], u[:-1]]) * size + u if len(u) else u, 1)
    used = np.flatnonzero(total)
    yield from dealt(used // size % parts, used.astype(np.uint64), total[used].astype(np.uint64))


def _pair_sums(batches):
    for bucket, (code, n) in gathered(batches):
        code, at = np.unique(code, return_inverse=True)
        yield from dealt(np.full(len(code), bucket), code, np.bincount(at, n).astype(np.uint64))


def _counted_pairs(texts: DataFrame, units: Units, label: np.ndarray, size: int, parts: int) -> np.ndarray:
    """[a, b]: how often label b follows label a."""
    sent = texts.sparkSession.sparkContext.broadcast((units, label))
    found = by_bucket(texts.select(*WORDS).mapInArrow(lambda b: _pairs(b, *sent.value, size, parts), BLOBS), parts).mapInArrow(_pair_sums, BLOBS)
    pairs = np.zeros(size * size)
    for code, times in to_driver(found):  # at most size ** 2 numbers
        pairs[code.astype(np.int64)] = times
    return pairs.reshape(size, size)


def _log(x: np.ndarray) -> np.ndarray:
    return x * np.log(np.maximum(x, 1))


def gains(table: np.ndarray, out: np.ndarray, into: np.ndarray, ww: float) -> np.ndarray:
    """Growth of the likelihood by a unit that joins each class of ``table``, which doesn't count it.  ``out`` and ``into``
    count its neighbours' classes after and before it, ``ww`` itself after itself."""
    rows_, cols, diagonal = table.sum(1), table.sum(0), table.diagonal()
    gain = (_log(table + out) - _log(table)).sum(1) + (_log(table.T + into) - _log(table.T)).sum(1)
    gain -= _log(diagonal + out) - _log(diagonal) + _log(diagonal + into) - _log(diagonal)
    gain += _log(diagonal + out + into + ww) - _log(diagonal)
    gain -= _log(rows_ + out.sum() + ww) - _log(rows_) + _log(cols + into.sum() + ww) - _log(cols)
    gain[0] = -np.inf
    return gain


def _neighbours(batches, units: Units, label: np.ndarray, placed: np.ndarray, size: int, parts: int):
    """Counts of (placed word, class after it), (placed word, class before it) and (placed word, itself), dealt by word."""
    per, held, many = 2 * size + 1, [], 0

    def summed():
        code, times = np.unique(np.concatenate(held), return_counts=True)
        yield from dealt(code // per % parts, code.astype(np.uint64), times.astype(np.uint64))

    for trained, hashes, endings, codes, *_ in chunks(batches):
        at = np.minimum(np.searchsorted(placed, hashes), len(placed) - 1)
        p = codes[:trained]
        c = np.concatenate([label[:1], label[units.of(hashes, endings)][p]])
        w = np.concatenate([[-1], np.where(placed[at] == hashes, at, -1)[p]])
        first, second = w[:-1] >= 0, w[1:] >= 0
        held += [w[:-1][first] * per + c[1:][first], w[1:][second] * per + size + c[:-1][second], w[1:][second & (w[:-1] == w[1:])] * per + 2 * size]
        many += sum(map(len, held[-3:]))
        if many > HELD:
            yield from summed()
            held, many = [], 0
    if held:
        yield from summed()


def _grown(table: np.ndarray, logs: np.ndarray, counts: np.ndarray, across: np.ndarray, ww: np.ndarray, old: np.ndarray) -> np.ndarray:
    """The part of ``gains`` by cells of ``table`` of a class and a neighbour's class, for many words; only neighbours' classes that a
    word has count.  ``logs`` is _log of the table; each word is first taken out of the table's row and column of its class."""
    table, logs = np.ascontiguousarray(table.T), np.ascontiguousarray(logs.T)
    word, neighbour = np.nonzero(counts)
    times, home, k = counts[word, neighbour], old[word], np.arange(len(word))
    cells, before = table[neighbour], logs[neighbour]
    cells[k, home] -= times
    same = np.flatnonzero(neighbour == home)
    cells[same] -= across[word[same]]
    cells[same, home[same]] -= ww[word[same]]
    np.maximum(cells, 0, out=cells)
    before[k, home], before[same] = _log(cells[k, home]), _log(cells[same])
    gain, starts = np.zeros(counts.shape), np.flatnonzero(np.diff(word, prepend=-1))
    if len(starts):
        gain[word[starts]] = np.add.reduceat(_log(cells + times[:, None]) - before, starts, axis=0)
    return gain


def best_classes(table: np.ndarray, logs: np.ndarray, lines: np.ndarray, old: np.ndarray) -> np.ndarray:
    """For words with counts ``lines`` (classes after, classes before, itself) in classes ``old`` of ``table``: the class that gains
    most once the word is taken out, the present one where none gains more.  The sums of ``gains``, without the cells that don't change."""
    size, every = len(table), np.arange(len(old))
    out, into, ww = lines[:, :size].copy(), lines[:, size:-1].copy(), lines[:, -1]
    out[every, old] -= ww
    into[every, old] -= ww
    gain = _grown(table, logs, out, into, ww, old) + _grown(table.T, logs.T, into, out, ww, old)
    both, after, before = ww[:, None], out.sum(1)[:, None], into.sum(1)[:, None]
    diagonal, rows_, cols = np.tile(table.diagonal(), (len(old), 1)), table.sum(1) - into, table.sum(0) - out
    diagonal[every, old] -= out[every, old] + into[every, old] + ww
    rows_[every, old] -= after[:, 0] + ww
    cols[every, old] -= before[:, 0] + ww
    alone, joined = _log(diagonal), _log(diagonal + out + into + both)
    gain += joined + alone - _log(diagonal + out) - _log(diagonal + into)
    gain -= _log(rows_ + after + both) - _log(rows_) + _log(cols + before + both) - _log(cols)
    gain[:, 0] = -np.inf
    best = np.argmax(gain, 1)
    return np.where(gain[every, best] > gain[every, old] + 1e-9, best, old)


def _placed(batches, table: np.ndarray, home: np.ndarray):
    """(placed word, its class): the class that gains most, its present one where none gains more."""
    per, logs = 2 * len(table) + 1, _log(table)
    for bucket, (code, n) in gathered(batches):
        code, at = np.unique(code.astype(np.int64), return_inverse=True)
        n, word = np.bincount(at, n), code // per
        starts = np.flatnonzero(np.diff(word, prepend=-1))
        of, chosen = np.cumsum(np.diff(word, prepend=-1) > 0) - 1, []
        for a in range(0, len(starts), TOGETHER):
            some = word[starts[a : a + TOGETHER]]
            cut = slice(starts[a], starts[a + TOGETHER] if a + TOGETHER < len(starts) else len(code))
            lines = np.zeros((len(some), per))
            lines[of[cut] - a, code[cut] % per] = n[cut]
            chosen.append(best_classes(table, logs, lines, home[some]))
        yield from dealt(np.full(len(starts), bucket), word[starts].astype(np.uint64), np.concatenate(chosen).astype(np.uint64))


def exchange(pairs: np.ndarray, classes: int, sweeps: int) -> np.ndarray:
    """Class of each unit; ``pairs[a, b]`` counts b after a.  Unit 0 keeps a class of its own, and no class is emptied on purpose."""
    size, counts = len(pairs), pairs.sum(0) + pairs.sum(1)
    label = np.empty(size, np.int64)
    order = np.argsort(-counts, kind="stable")
    order = order[order != 0]
    label[0] = 0
    label[order] = 1 + np.arange(size - 1) % (classes - 1)
    one = np.zeros((size, classes))
    one[np.arange(size), label] = 1
    right, left = pairs @ one, pairs.T @ one  # from a unit to classes, from classes to a unit
    table = one.T @ right
    for _ in range(sweeps):
        moved = 0
        for w in order.tolist():
            if not counts[w]:
                continue
            a, ww = label[w], pairs[w, w]
            out, into = right[w].copy(), left[w].copy()
            out[a] -= ww
            into[a] -= ww
            table[a, :] -= out
            table[:, a] -= into
            table[a, a] -= ww
            gain = gains(table, out, into, ww)
            b = int(np.argmax(gain))
            if gain[b] <= gain[a] + 1e-9:
                b = a
            table[b, :] += out
            table[:, b] += into
            table[b, b] += ww
            if b != a:
                moved += 1
                label[w] = b
                right[:, a] -= pairs[:, w]
                right[:, b] += pairs[:, w]
                left[:, a] -= pairs[w, :]
                left[:, b] += pairs[w, :]
        if not moved:
            break
    return label


class Model:
    """What scorers need; it grows with the words of LEAST_COUNT occurrences."""

    def __init__(self, units: Units, label, transitions, class_count, class_words, top_hash, top_count, tokens: int, words: int):
        self.units, self.label, self.tokens, self.words = units, label, tokens, words
        k = len(class_count)
        prior = (class_count + HALF) / (class_count.sum() + HALF * k)
        self.transition = np.log10((transitions + TRANSITION_WEIGHT * prior) / (transitions.sum(1, keepdims=True) + TRANSITION_WEIGHT))
        self.emission_base = -np.log10(class_count + HALF * (class_words + 1))
        order = np.argsort(top_hash)
        self.top_hash, self.top_count = top_hash[order], top_count[order]
        self.base = -math.log10(tokens + HALF * (words + 1))

    def counts(self, hashes: np.ndarray) -> np.ndarray:
        """Training counts of the frequent words, -1 for others."""
        if not len(self.top_hash):
            return np.full(len(hashes), -1, np.int64)
        at = np.minimum(np.searchsorted(self.top_hash, hashes), len(self.top_hash) - 1)
        return np.where(self.top_hash[at] == hashes, self.top_count[at], -1)


def _most_frequent(counts: DataFrame, most: int):
    """h, ending, c of the most frequent words, most frequent first: all whose count lies in the bins above the one that would exceed
    ``most`` words.  Bins are fine steps of the logarithm, so the driver gets some hundreds of numbers, then ``most`` rows."""
    step = F.floor(F.log2("c") * 64).cast("int")
    bins = sorted(((r["b"], r["n"]) for r in counts.groupBy(step.alias("b")).agg(F.count("*").alias("n")).collect()), reverse=True)
    total, least = 0, None
    for b, n in bins:
        total += n
        if total > most:
            break
        least = b
    found = counts.where(step >= F.lit(least)) if least is not None else counts.limit(0)
    return found.select("h", "ending", "c").toPandas().sort_values(["c", "h"], ascending=[False, True])


def train(docs: DataFrame, **options) -> tuple[Model, DataFrame]:
    """The model of (doc_id, text), and the counts of all its words."""
    return train_encoded(encoded(docs.select("doc_id", "text", F.lit(True).alias("train"))), **options)


def train_encoded(texts: DataFrame, own: int = OWN, classes: int = CLASSES, sweeps: int = SWEEPS, frequent: int = FREQUENT, least: int = LEAST_COUNT) -> tuple[Model, DataFrame]:
    """The same from the training documents of ``encoded``."""
    spark = texts.sparkSession
    counts = staged(word_counts(texts), "word-counts")
    total = counts.agg(F.coalesce(F.sum("c"), F.lit(0)).alias("n"), F.count("*").alias("v")).first()
    top = _most_frequent(counts, frequent)
    hashes, n = top["h"].to_numpy(np.int64).view(np.uint64), top["c"].to_numpy(np.int64)
    words = hashes != np.uint64(END)
    owned, endings = hashes[words][:own], top["ending"].to_numpy(np.int64)[words][:own]
    units = Units(owned)
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    pairs = _counted_pairs(texts, units, np.arange(units.size), units.size, parts)
    label = exchange(pairs, classes, sweeps)
    one = np.zeros((units.size, classes))
    one[np.arange(units.size), label] = 1
    transitions = one.T @ pairs @ one
    # the other words of enough occurrences, against the classes found
    is_word = F.col("h") != int(np.uint64(END).view(np.int64))
    more = counts.where((F.col("c") >= least) & is_word).select("h", "ending").toPandas()
    placed, of = more["h"].to_numpy(np.int64).view(np.uint64), more["ending"].to_numpy(np.int64)
    fresh = ~np.isin(placed, owned)
    order = np.argsort(placed[fresh])
    placed, of = placed[fresh][order], of[fresh][order]
    if len(placed):
        home = label[units.of(placed, of)]
        sent = spark.sparkContext.broadcast((units, label, placed))
        model_sent = spark.sparkContext.broadcast((transitions, home))
        found = by_bucket(texts.select(*WORDS).mapInArrow(lambda b: _neighbours(b, *sent.value, classes, parts), BLOBS), parts).mapInArrow(lambda b: _placed(b, *model_sent.value), BLOBS)
        chosen = home.copy()
        for word, cls in to_driver(found):  # one number for each placed word
            chosen[word.astype(np.int64)] = cls
        k = 1 + len(units.own)
        every = np.concatenate([units.own, placed])
        label = np.concatenate([label[:1], np.concatenate([label[1:k], chosen])[np.argsort(every)], label[k:]])
        units, endings = Units(every), np.concatenate([endings, of])
        transitions = _counted_pairs(texts, units, label, classes, parts)
    # words by unit: the end and the words above are one each, endings hold the rest
    rest = counts.where(is_word).groupBy("ending").agg(F.count("*").alias("v")).toPandas()
    unit_words = np.ones(units.size)
    unit_words[-ENDINGS:] = -np.bincount(endings, minlength=ENDINGS)
    unit_words[units.size - ENDINGS + rest["ending"].to_numpy(np.int64)] += rest["v"]
    class_words = np.bincount(label, unit_words, minlength=classes)
    model = Model(units, label, transitions, transitions.sum(0), class_words, hashes, n, int(total["n"]), int(total["v"]))
    return model, counts


SCORED = "row long, doc_id long, k long, times long, n_tokens long, known long, base double, model double"


def _score(batches, sent):
    model: Model = sent.value
    for _, hashes, endings, codes, row, doc, known_id, sizes in chunks(batches):
        found = model.counts(hashes)
        of = model.label[model.units.of(hashes, endings)]
        starts = np.cumsum(sizes) - sizes
        c = of[codes]
        more = model.emission_base[of][codes] + model.transition[np.concatenate([model.label[:1], c[:-1]]), c]
        known = (found >= 0)[codes]
        first = np.where(found >= 0, np.log10(np.maximum(found, 0) + HALF), 0.0)[codes]
        lines = (row, doc, row, np.zeros(len(row), np.int64), sizes, np.add.reduceat(known, starts, dtype=np.int64), np.add.reduceat(first, starts), np.add.reduceat(more, starts))
        # a word that the model has no count for: a line for each document, which the counts are joined to
        rare, times = np.unique((np.repeat(np.arange(len(row)), sizes) * len(hashes) + codes)[~known], return_counts=True)
        at, none = rare // len(hashes), np.zeros(len(rare), np.int64)
        cols = [np.concatenate(x) for x in zip(lines, (row[at], doc[at], hashes[rare % len(hashes)].view(np.int64), times, none, none, none, none))]
        null = ~np.concatenate([known_id, known_id[at]])
        yield pa.RecordBatch.from_arrays([pa.array(x, mask=null if i == 1 else None) for i, x in enumerate(cols)], [x.split()[0] for x in SCORED.split(", ")])


def score(docs: DataFrame, held_out_fold: int = 1, id_col="doc_id", text_col="text", **options) -> DataFrame:
    """Base and model scores of every row; training leaves out the rows of ``held_out_fold``."""
    slim = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    texts = encoded(slim.withColumn("train", id_fold(F.col("doc_id")) != held_out_fold))
    model, counts = train_encoded(texts, **options)
    sent = slim.sparkSession.sparkContext.broadcast(model)
    parts = texts.mapInArrow(lambda b: _score(b, sent), SCORED)
    looked = parts.join(counts.select(F.col("h").alias("k"), "c"), "k", "left")
    rare = F.col("times") > 0
    log_rare = F.when(rare, F.col("times") * F.log10(F.coalesce("c", F.lit(0)) + HALF)).otherwise(0.0)
    per = looked.groupBy("row").agg(
        F.max("doc_id").alias("doc_id"), F.sum("n_tokens").alias("n_tokens"),
        F.sum(F.col("known") + F.when(rare & (F.col("c") > 0), F.col("times")).otherwise(0)).alias("n_known"),
        F.sum(F.col("base") + log_rare).alias("words_score"), F.sum("model").alias("class_score"),
    )
    return per.select(
        "doc_id", (id_fold(F.col("doc_id")) == held_out_fold).alias("held_out"), "n_tokens", "n_known",
        F.lit(model.tokens).cast("long").alias("train_tokens"),
        (F.col("words_score") + F.col("n_tokens") * F.lit(model.base)).alias("base_score"),
        (F.col("words_score") + F.col("class_score")).alias("score"),
        F.pow(F.lit(10.0), -(F.col("words_score") + F.col("class_score")) / F.col("n_tokens")).alias("perplexity"),
    )
