"""Decontamination against benchmark items with a generalised suffix automaton.

All items' normalised words go into one automaton.  Each document's words are
streamed through it; the length of the longest match that ends at each word is
tracked, and where it reaches a window (13 item words, or a whole shorter item)
the window's words are hit.  Runs of words that are too short or that no item
has are skipped before the walk, as they cannot hold a window.

Defined cases: null texts and items have no words; an item without words is
nowhere; equal items are all named; words of an item with a null id are hit as
any others, but it has no name to list; ties and repeated rows are treated row
by row; empty tables give empty results.  Only id and text columns are read.
The automaton is broadcast for at most MOST_ITEM_WORDS item words; a larger
benchmark is cut into shards of that size, which run one after another.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator
from itertools import repeat

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import lower_ascii, rows, staged

NORMAL_WORD = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
WINDOW, MIN_HIT, COVERAGE = 13, 1, 20
MOST_ITEM_WORDS = 200_000


def normal_words(text: str | None) -> list[str]:
    return NORMAL_WORD.findall(lower_ascii(text)) if text else []


class SuffixAutomaton:
    """Of several sequences of word numbers; next[s]: word -> state."""

    def __init__(self):
        self.next: list[dict[int, int]] = [{}]
        self.link, self.length = [-1], [0]

    def _state(self, length: int, link: int, nxt: dict[int, int]) -> int:
        self.next.append(nxt)
        self.link.append(link)
        self.length.append(length)
        return len(self.link) - 1

    def add(self, words: list[int]) -> None:
        last = 0
        for w in words:
            last = self._extend(last, w)

    def _clone(self, p: int, w: int, q: int) -> int:
        c = self._state(self.length[p] + 1, self.link[q], dict(self.next[q]))
        while p >= 0 and self.next[p].get(w) == q:
            self.next[p][w] = c
            p = self.link[p]
        self.link[q] = c
        return c

    def _extend(self, last: int, w: int) -> int:
        q = self.next[last].get(w)
        if q is not None:  # an earlier item has this prefix
            return q if self.length[q] == self.length[last] + 1 else self._clone(last, w, q)
        new, p = self._state(self.length[last] + 1, 0, {}), last
        while p >= 0 and w not in self.next[p]:
            self.next[p][w] = new
            p = self.link[p]
        if p >= 0:
            q = self.next[p][w]
            self.link[new] = q if self.length[q] == self.length[p] + 1 else self._clone(p, w, q)
        return new

    def step(self, state: int, length: int, w: int) -> tuple[int, int]:
        """State and length of the longest match after one more word."""
        while state and w not in self.next[state]:
            state = self.link[state]
            length = self.length[state]
        to = self.next[state].get(w)
        return (to, length + 1) if to is not None else (0, 0)


class Items:
    """The automaton of some items, with the windows that name them."""

    def __init__(self, items: list[tuple[str, list[str]]], window: int = WINDOW):
        self.number: dict[str, int] = {}
        self.automaton, self.windows = SuffixAutomaton(), {}
        for item, words in items:
            ids = [self.number.setdefault(w, len(self.number)) for w in words]
            if not ids:
                continue
            self.automaton.add(ids)
            n = min(window, len(ids))
            for at in range(len(ids) - n + 1):
                self.windows.setdefault(tuple(ids[at : at + n]), set()).add(item)
        self.lengths = sorted({len(w) for w in self.windows})

    def find(self, words: list[str]) -> tuple[list[int], list[int], set[str]]:
        """Merged hit ranges [start, end) of a document's words and the items that occur."""
        starts, ends, items = [], [], set()
        if not words or not self.lengths:
            return starts, ends, items
        get = self.number.get
        ids = [get(w, -1) for w in words]
        least = self.lengths[0]
        known = np.asarray(ids) >= 0
        edge = np.flatnonzero(np.diff(np.concatenate([[False], known, [False]]).astype(np.int8)))
        step, windows, lengths = self.automaton.step, self.windows, self.lengths
        for a, b in zip(edge[::2].tolist(), edge[1::2].tolist()):
            if b - a < least:
                continue
            state = length = 0
            for at in range(a, b):
                state, length = step(state, length, ids[at])
                if length < least:
                    continue
                for n in lengths:
                    if n > length:
                        break
                    if found := windows.get(tuple(ids[at + 1 - n : at + 1])):
                        items |= found
                        if ends and at + 1 - n <= ends[-1]:
                            ends[-1] = at + 1
                            while len(starts) > 1 and at + 1 - n <= ends[-2]:
                                starts.pop(), ends.pop()
                                ends[-1] = at + 1
                            starts[-1] = min(starts[-1], at + 1 - n)
                        else:
                            starts.append(at + 1 - n)
                            ends.append(at + 1)
        return starts, ends, items


def shards(benchmark: DataFrame, window: int = WINDOW, item_col="item_id", text_col="text", most=MOST_ITEM_WORDS) -> Iterator[tuple[Items, bool]]:
    """Automata of at most ``most`` words (one item more at most), and whether each is the last.  Items come to the driver one at a
    time, and of the automata there is one at a time."""
    held, total = [], 0
    for item, text in benchmark.select(F.col(item_col).cast("string"), F.col(text_col).cast("string")).toLocalIterator():
        if total >= most:
            yield Items(held, window), False
            held, total = [], 0
        words = normal_words(text)
        held.append((item, words))
        total += len(words)
    yield Items(held, window), True


FOUND = "doc_id long, n_words long, starts array<int>, ends array<int>, items array<string>"


def merged(starts: list[int], ends: list[int]) -> tuple[list[int], list[int]]:
    """Union of ranges."""
    out_s, out_e = [], []
    for a, b in sorted(zip(starts, ends)):
        if out_e and a <= out_e[-1]:
            out_e[-1] = max(out_e[-1], b)
        else:
            out_s.append(a)
            out_e.append(b)
    return out_s, out_e


def spans(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, id_col="doc_id", text_col="text", most=MOST_ITEM_WORDS) -> DataFrame:
    """Per document: words, merged hit ranges in words, items that occur.  Shards run one after another over the same rows, which
    are written in between, so that driver and workers hold one shard at a time."""
    context = docs.sparkSession.sparkContext
    none = (F.array().cast("array<int>"), F.array().cast("array<int>"), F.array().cast("array<string>"))
    out = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.lit(0).cast("long").alias("n_words"), *(c.alias(n) for c, n in zip(none, ("starts", "ends", "items"))), F.col(text_col).cast("string").alias("text"))
    for shard, final in shards(benchmark, window, text_col="text", most=most):
        sent = context.broadcast(shard)

        def run(batches, sent=sent, final=final):
            items, names = sent.value, ["doc_id", "n_words", "starts", "ends", "items", "text"][: 5 if final else 6]
            for batch in rows(batches):
                n, cols = [], ([], [], [])
                earlier = zip(*(batch.column(i).to_pylist() for i in (2, 3, 4)))
                for t, (s0, e0, i0) in zip(batch.column(5).to_pylist(), earlier):
                    words = normal_words(t)
                    s, e, i = items.find(words)
                    s, e = merged(s0 + s, e0 + e) if s0 else (s, e)
                    n.append(len(words))
                    for col, x in zip(cols, (s, e, sorted(i.union(i0) - {None}))):
                        col.append(x)
                made = [pa.array(n, pa.int64()), *(pa.array(c, pa.list_(t)) for c, t in zip(cols, (pa.int32(), pa.int32(), pa.string())))]
                yield pa.RecordBatch.from_arrays([batch.column(0), *made, *([] if final else [batch.column(5)])], names)

        out = out.mapInArrow(run, FOUND + ("" if final else ", text string"))
        if not final:
            out = staged(out, "shard")
            sent.unpersist()
    return out


def contamination(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, id_col="doc_id", text_col="text", most=MOST_ITEM_WORDS, coverage=COVERAGE) -> DataFrame:
    """Per document: words, hit words, items, a digest of the items, and whether hits reach 1/``coverage`` of its words."""
    n_hit = F.expr("aggregate(zip_with(ends, starts, (e, s) -> e - s), 0L, (a, x) -> a + x)")
    return spans(docs, benchmark, window, id_col, text_col, most).select(
        "doc_id", "n_words", n_hit.alias("n_hit"), F.size("items").cast("long").alias("n_items"),
        F.sha2(F.array_join("items", ","), 256).alias("items_sha256"),
        ((n_hit >= MIN_HIT) & (coverage * n_hit >= F.col("n_words"))).alias("contaminated"),
    )


def remove_spans(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, text_col="text", most=MOST_ITEM_WORDS, coverage=COVERAGE, longest: int | None = None, excise=False) -> DataFrame:
    """The rows of ``docs`` that are not contaminated: hit words stay under 1/``coverage`` of all, and no hit range is longer
    than ``longest`` words.  With ``excise`` the hit ranges of the rows that stay are cut from their texts.  Rows carry their
    ranges from shard to shard, and the last shard judges and cuts, so the size of the shards changes nothing."""
    context, schema, at = docs.sparkSession.sparkContext, docs.schema, docs.columns.index(text_col)
    ranges = [T.StructField(_unused(name, docs.columns), T.ArrayType(T.IntegerType())) for name in ("starts", "ends")]
    for k, (shard, final) in enumerate(shards(benchmark, window, most=most)):
        sent, first = context.broadcast(shard), k == 0

        def run(batches, sent=sent, first=first, final=final):
            items = sent.value
            for batch in rows(batches):
                keep, out, cols = [], [], ([], [])
                earlier = repeat(([], [])) if first else zip(*(batch.column(i).to_pylist() for i in (-2, -1)))
                for t, (s0, e0) in zip(batch.column(at).to_pylist(), earlier):
                    words = normal_words(t)
                    s, e, _ = items.find(words)
                    s, e = merged(s0 + s, e0 + e) if s0 else (s, e)
                    if not final:
                        cols[0].append(s), cols[1].append(e)
                        continue
                    hit = sum(e) - sum(s)
                    keep.append(not (hit >= MIN_HIT and coverage * hit >= len(words)) and (longest is None or all(b - a <= longest for a, b in zip(s, e))))
                    out.append(_without(t, s, e) if excise and s else t)
                names, made = batch.schema.names, batch.columns
                if not first:
                    names, made = names[:-2], made[:-2]
                if not final:
                    yield pa.RecordBatch.from_arrays([*made, *(pa.array(c, pa.list_(pa.int32())) for c in cols)], [*names, *(f.name for f in ranges)])
                    continue
                if excise:
                    made[at] = pa.array(out, pa.string())
                yield pa.RecordBatch.from_arrays(made, names).filter(pa.array(keep, pa.bool_()))

        docs = docs.mapInArrow(run, schema if final else T.StructType([*schema.fields, *ranges]))
        if not final:
            docs = staged(docs, "shard")
            sent.unpersist()
    return docs


def _unused(name: str, columns: list[str]) -> str:
    """A column name that no column has, upper and lower case being the same."""
    while name.lower() in {c.lower() for c in columns}:
        name = f"_{name}"
    return name


def _without(text: str, starts: list[int], ends: list[int]) -> str:
    """The text without the words of the ranges; a lower-cased text has its words at the same places."""
    at = [m.span() for m in NORMAL_WORD.finditer(lower_ascii(text))]
    out, end = [], 0
    for a, b in zip(starts, ends):
        out.append(text[end : at[a][0]])
        end = at[b - 1][1]
    return "".join([*out, text[end:]])
