"""Toxicity scores by logistic regression trained with FTRL-proximal updates
over hashed word n-grams and skip-grams.

Each coordinate has its own learning rate; the L1 term keeps most weights at
zero, so the model is a short sorted table that is broadcast to the scorers
(its size is bounded by ``2 ** bits`` and is checked).  Training reads a
bounded sample of labelled rows (``most_rows``, lowest id hash first) in one
task; scoring reads every whole text.

Defined cases: null and empty texts have only the bias feature; rows without a
label don't train; repeated rows are scored each; without any training row all
scores are 0.5 less a bias of zero.  Only the id, text and label columns are read.
"""

from __future__ import annotations

from itertools import chain

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import CACHE_ENTRIES, WORD, WordHashes, id_fold, mix, rows

BITS, MOST_ROWS, EPOCHS = 22, 20_000, 4
#: Stem lengths: in inflected languages a stem carries what a single word form is too rare to show.
STEMS = (5, 7)
PUNCTUATION = ".,;:!?\"'()|*%$&#"
ALPHA, BETA, L1, L2 = 0.5, 1.0, 2.0, 0.1
#: Broadcast bound: a sparse weight takes 12 bytes.
MOST_WEIGHTS = 2_000_000


class StemHashes(dict):
    """word -> hashes of its stems (leading letters, of each length in STEMS that the word exceeds)."""

    def __missing__(self, word: str) -> tuple[int, ...]:
        if len(self) >= CACHE_ENTRIES:
            self.clear()
        word_only = word.strip(PUNCTUATION)
        found = self[word] = tuple(xxhash.xxh3_64_intdigest(word_only[:n].encode("utf-8", "surrogatepass"), seed=n) for n in STEMS if len(word_only) > n)
        return found


class TermHashes(WordHashes):
    """word -> hash of the word without punctuation at its ends."""

    def __missing__(self, word: str) -> int:
        if len(self) >= CACHE_ENTRIES:
            self.clear()
        found = self[word] = xxhash.xxh3_64_intdigest((word.strip(PUNCTUATION) or word).encode("utf-8", "surrogatepass"))
        return found


def features(text: str | None, hashes: WordHashes, stems: StemHashes, bits: int = BITS) -> np.ndarray:
    """Distinct feature slots: words, their stems, pairs of neighbours and pairs that skip a word, of the lower-cased text; slot 0 is the bias."""
    words = WORD.findall((text or "").lower())
    h = hashes.of(words)
    parts = [h, np.fromiter(chain.from_iterable(map(stems.__getitem__, set(words))), np.uint64)]
    for gap, salt in ((1, 0x51), (2, 0xA3)):
        if len(h) > gap:
            parts.append(mix(h[:-gap] * np.uint64(3) + mix(h[gap:] + np.uint64(salt))))
    slots = np.concatenate(parts) & np.uint64((1 << bits) - 1)
    return np.concatenate([[0], np.unique(slots[slots > 0])]).astype(np.int64)


class Ftrl:
    """Follow-the-regularised-leader with per-coordinate rates, for binary features."""

    def __init__(self, bits: int = BITS, alpha=ALPHA, beta=BETA, l1=L1, l2=L2):
        self.z, self.n = np.zeros(1 << bits), np.zeros(1 << bits)
        self.alpha, self.beta, self.l1, self.l2 = alpha, beta, l1, l2

    def weights(self, slots: np.ndarray) -> np.ndarray:
        z, n = self.z[slots], self.n[slots]
        l1 = np.where(slots == 0, 0.0, self.l1)
        return np.where(np.abs(z) <= l1, 0.0, -(z - np.sign(z) * l1) / ((self.beta + np.sqrt(n)) / self.alpha + self.l2))

    def update(self, slots: np.ndarray, label: int, weight: float = 1.0) -> float:
        w = self.weights(slots)
        p = 1 / (1 + np.exp(-np.clip(w.sum(), -35, 35)))
        g = (p - label) * weight
        n = self.n[slots]
        sigma = (np.sqrt(n + g * g) - np.sqrt(n)) / self.alpha
        self.z[slots] += g - sigma * w
        self.n[slots] = n + g * g
        return p

    def sparse(self) -> tuple[np.ndarray, np.ndarray]:
        used = np.flatnonzero(self.n)
        w = self.weights(used)
        return used[w != 0], w[w != 0]


def _train(batches, epochs: int, bits: int):
    """One pass of every epoch over the task's rows, in an order fixed by a seed."""
    hashes, stems = TermHashes(), StemHashes()
    keys, labels, held, ends = [], [], [], [np.zeros(1, np.int64)]
    for batch in rows(batches):
        found = [features(t, hashes, stems, bits).astype(np.int32) for t in batch.column(1).to_pylist()]
        keys += batch.column(0).to_pylist()
        labels += batch.column(2).to_pylist()
        held.append(np.concatenate([np.empty(0, np.int32), *found]))  # one large array goes back to the system when it is freed
        ends.append(ends[-1][-1] + np.cumsum([len(x) for x in found], dtype=np.int64))
    hashes.clear(), stems.clear()
    model = Ftrl(bits)
    flat, ends = np.concatenate([np.empty(0, np.int32), *held]), np.concatenate(ends)
    del held
    order = sorted(range(len(keys)), key=lambda i: keys[i])
    for epoch in range(epochs):
        for i in np.random.default_rng(epoch).permutation(len(order)):
            at = order[i]
            model.update(flat[ends[at] : ends[at + 1]].astype(np.int64), labels[at])
    slots, weights = model.sparse()
    yield pa.RecordBatch.from_pydict({"slot": pa.array(slots, pa.int64()), "weight": pa.array(weights, pa.float64())})


def train(docs: DataFrame, labels: DataFrame, label_col="toxic", id_col="doc_id", text_col="text", most_rows=MOST_ROWS, epochs=EPOCHS, bits=BITS) -> tuple[np.ndarray, np.ndarray]:
    """Sparse weights (slots, weights) from at most ``most_rows`` labelled documents outside the held-out fold."""
    wanted = labels.select(F.col(id_col).alias("k"), F.col(label_col).cast("int").alias("y")).where(F.col("y").isNotNull() & F.col("k").isNotNull() & (id_fold(F.col("k")) != 0))
    chosen = F.broadcast(wanted.select("k", "y", F.xxhash64("k").alias("h")).orderBy("h", "k", "y").limit(most_rows))  # bounded by most_rows
    sample = docs.select(F.col(id_col).alias("k"), F.col(text_col).alias("x")).join(chosen, "k")
    found = sample.select("h", F.col("x").cast("string"), "y").repartition(1).mapInArrow(lambda b: _train(b, epochs, bits), "slot long, weight double")
    table = found.toPandas()  # at most 2**bits weights
    if len(table) > MOST_WEIGHTS:
        raise ValueError(f"{len(table)} weights are more than the broadcast bound of {MOST_WEIGHTS}: raise L1")
    table = table.sort_values("slot")
    return table["slot"].to_numpy(np.int64), table["weight"].to_numpy()


def _score(batches, model, bits: int):
    slots, weights = model.value
    dense = np.zeros(1 << bits, np.float32)
    dense[slots] = weights
    hashes, stems = TermHashes(), StemHashes()
    for batch in rows(batches):
        z = np.array([dense[features(t, hashes, stems, bits)].sum(dtype=np.float64) for t in batch.column(1).to_pylist()], np.float64)
        yield pa.RecordBatch.from_pydict({"doc_id": batch.column(0), "score": pa.array(1 / (1 + np.exp(-np.clip(z, -35, 35))), pa.float64())})


def toxicity(docs: DataFrame, labels: DataFrame, id_col="doc_id", text_col="text", label_col="toxic", bits=BITS, **training) -> DataFrame:
    """doc_id, held_out, score and predicted for every row of ``docs``."""
    model = docs.sparkSession.sparkContext.broadcast(train(docs, labels, label_col, id_col, text_col, bits=bits, **training))
    slim = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    scored = slim.mapInArrow(lambda b: _score(b, model, bits), "doc_id long, score double")
    return scored.select("doc_id", (id_fold(F.col("doc_id")) == 0).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))


def drop_toxic(docs: DataFrame, labels: DataFrame, text_col="text", id_col="doc_id", bits=BITS, threshold=0.5, source: DataFrame | None = None, **training) -> DataFrame:
    """The rows of ``docs`` that score below ``threshold``, all columns as they were; training texts come from ``source``."""
    model = docs.sparkSession.sparkContext.broadcast(train(docs if source is None else source, labels, "toxic", id_col, text_col, bits=bits, **training))
    at = docs.columns.index(text_col)
    schema = docs.schema

    def clean(batches):
        slots, weights = model.value
        dense = np.zeros(1 << bits, np.float32)
        dense[slots] = weights
        hashes, stems, most = TermHashes(), StemHashes(), np.log(threshold / (1 - threshold))
        for batch in rows(batches):
            below = [bool(dense[features(t, hashes, stems, bits)].sum(dtype=np.float64) < most) for t in batch.column(at).to_pylist()]
            yield batch.filter(pa.array(below, pa.bool_()))

    return docs.mapInArrow(clean, schema)
