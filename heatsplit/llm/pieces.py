"""Encoding and decoding with a published piece vocabulary.

An Aho-Corasick automaton over the pieces finds every piece that ends at each
position (it follows the output links); one pass relaxes the best score at that
position.  Characters that no piece has become byte tokens.  Texts are cut where
no piece can cross (before spaces, at characters without pieces), which leaves
the best segmentation unchanged and lets repeated words be looked up.

Scores are log probabilities.  A unigram model file has them.  The scores of a
merge model are ranks, whose sums mean nothing; their places in the order of
frequency do, so a piece of rank r gets probability in proportion to
1 / (r + RANK_SHIFT).  No tokenizer is trained: the rule needs the file alone.
Ids are then those of the best segmentation under these probabilities, not those
of the file's own merges.

Ties: the longer piece wins.  Null text counts as empty and has no tokens.  A
space is stored as U+2581; a literal U+2581 becomes bytes, so decoding gives
back every text exactly.  Repeated rows are encoded each; an empty table gives
an empty result.  Only the id and text columns are read.
"""

from __future__ import annotations

import math
import re
import zlib
from array import array

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import CACHE_ENTRIES, rows

SPACE = "▁"
#: Score of a character without a piece below the lowest score of the vocabulary.
BYTE_PENALTY = 10.0
#: Flattens the law of ranks for the most frequent pieces.
RANK_SHIFT = 100.0


def default_model() -> str:
    from heatsplit import _tokenizer_assets as vocabularies

    return vocabularies.path("piece_bpe_32k.model")


def log_probabilities(scores: dict[int, float]) -> dict[int, float]:
    """The scores of a model's pieces by id, or, where they are whole numbers, the ranks of merges, the law of ranks."""
    if not all(s <= 0 and s == int(s) for s in scores.values()):
        return scores
    order = sorted(scores, key=lambda i: (-scores[i], i))  # some pieces have no rank but a very low score, and come last
    total = math.log(sum(1 / (r + RANK_SHIFT) for r in range(len(order))))
    return {i: -math.log(r + RANK_SHIFT) - total for r, i in enumerate(order)}


class Codec:
    """The pieces of a model file as an automaton, with encode and decode."""

    def __init__(self, model: str | None = None, table: list[tuple[str, float]] | None = None):
        """``table``: (piece, score) pairs instead of a model file; bytes then follow after them."""
        if table is None:
            import sentencepiece

            m = sentencepiece.SentencePieceProcessor(model_file=model or default_model())
            every = range(m.get_piece_size())
            scores = log_probabilities({i: m.get_score(i) for i in every if not (m.is_byte(i) or m.is_control(i) or m.is_unknown(i) or m.is_unused(i))})
            pieces = {m.id_to_piece(i): (s, i) for i, s in scores.items()}
            self.bytes_at = {int(m.id_to_piece(i)[1:-1], 16): i for i in every if m.is_byte(i)}
            size = m.get_piece_size()
        else:
            pieces = {p: (s, i) for i, (p, s) in enumerate(table)}
            self.bytes_at = {b: len(table) + b for b in range(256)}
            size = len(table) + 256
        if len(self.bytes_at) < 256:
            raise ValueError("the vocabulary has no byte tokens")
        self.width = "<u2" if size <= 1 << 16 else "<u4"
        self._build(pieces)
        self.raw = [b""] * size
        for p, (_, i) in pieces.items():
            self.raw[i] = p.replace(SPACE, " ").encode()
        for b, i in self.bytes_at.items():
            self.raw[i] = bytes([b])
        self.byte_ids = np.array(sorted(self.bytes_at.values()), self.width)
        self.known: dict[str, bytes] = {}

    def _build(self, pieces: dict[str, tuple[float, int]]) -> None:
        import ahocorasick

        self.covered = set("".join(pieces))
        lowest = min((s for s, _ in pieces.values()), default=0.0) - BYTE_PENALTY
        self.automaton = ahocorasick.Automaton()
        for p, (s, i) in pieces.items():
            self.automaton.add_word(p, (len(p), s, i))
        for c in self.covered - set(pieces):
            self.automaton.add_word(c, (1, lowest, -1))
        if pieces:
            self.automaton.make_automaton()
        inner = any(SPACE in p.lstrip(SPACE) for p in pieces)
        self.cut = re.compile(r"(?s).+" if inner else r" *[^ ]+| +" if "\n" in self.covered else r" *[^ \n]+|\n| +")

    def _best(self, text: str) -> list[int]:
        """Ids of the best segmentation of a text whose characters all have entries; -1-k: byte token of character k."""
        n = len(text)
        score, back, of = array("d", [0.0]) + array("d", [-math.inf]) * n, array("l", [0]) * (n + 1), array("l", [0]) * (n + 1)
        for end, (length, s, i) in self.automaton.iter(text):
            start = end + 1 - length
            at = score[start] + s
            if at > score[end + 1]:
                score[end + 1], back[end + 1], of[end + 1] = at, start, i
        out, end = [], n
        while end:
            start, i = back[end], of[end]
            out.append(i if i >= 0 else -1 - start)
            end = start
        return out[::-1]

    def _chunk(self, chunk: str) -> bytes:
        ids, run = [], []

        def flush():
            text = "".join(run)
            for i in self._best(text) if text else ():
                ids.extend([i] if i >= 0 else [self.bytes_at[b] for b in text[-1 - i].encode()])
            run.clear()

        for c in chunk:
            if c == " " and SPACE in self.covered:
                run.append(SPACE)
            elif c != SPACE and c in self.covered:
                run.append(c)
            else:
                flush()
                ids.extend(self.bytes_at[b] for b in c.encode())
        flush()
        return np.array(ids, self.width).tobytes()

    def encode(self, text: str | None) -> np.ndarray:
        if not text:
            return np.empty(0, self.width)
        known, out = self.known, []
        for chunk in self.cut.findall(" " + text):
            coded = known.get(chunk)
            if coded is None:
                if len(known) >= CACHE_ENTRIES:
                    known.clear()
                coded = self._chunk(chunk)
                if len(chunk) <= 64:
                    known[chunk] = coded
            out.append(coded)
        return np.frombuffer(b"".join(out), self.width)

    def decode(self, ids: np.ndarray) -> str:
        return b"".join(map(self.raw.__getitem__, ids.tolist())).decode()[1:]


def encode(docs: DataFrame, model: str | None = None, id_col="doc_id", text_col="text") -> DataFrame:
    """doc_id, token_ids array<int> for every row."""

    def run(batches):
        codec = Codec(model)
        for batch in rows(batches):
            ids = [codec.encode(t) for t in batch.column(1).to_pylist()]
            ends = np.cumsum([0, *map(len, ids)])
            flat = np.concatenate([np.empty(0, codec.width), *ids]).astype(np.int32)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(flat, pa.int32()))], ["doc_id", "token_ids"])

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string")).mapInArrow(run, "doc_id long, token_ids array<int>")


def decode(coded: DataFrame, model: str | None = None, id_col="doc_id", ids_col="token_ids") -> DataFrame:
    """doc_id, text for every row of token ids; null ids give null text."""

    def run(batches):
        codec = Codec(model)
        for batch in rows(batches):
            out = [None if x is None else codec.decode(np.asarray(x, np.int64)) for x in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(out, pa.string())], ["doc_id", "text"])

    return coded.select(F.col(id_col).cast("long").alias("doc_id"), F.col(ids_col).cast("array<int>")).mapInArrow(run, "doc_id long, text string")


DIGEST = "doc_id long, n_tokens long, n_byte_tokens long, ids_crc32 long, round_trip boolean"


def encode_digest(docs: DataFrame, model: str | None = None, id_col="doc_id", text_col="text") -> DataFrame:
    """Per document: tokens, byte tokens, the CRC of its ids as little-endian 32-bit integers, and whether decoding gives its text again."""

    def run(batches):
        codec = Codec(model)
        for batch in rows(batches):
            out = []
            for t in batch.column(1).to_pylist():
                ids = codec.encode(t)
                out.append((len(ids), int(np.isin(ids, codec.byte_ids).sum()), zlib.crc32(ids.astype("<u4").tobytes()), codec.decode(ids) == (t or "")))
            cols = list(zip(*out)) if out else [()] * 4
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(c, pa.int64()) for c in cols[:3]), pa.array(cols[3], pa.bool_())], ["doc_id", "n_tokens", "n_byte_tokens", "ids_crc32", "round_trip"])

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string")).mapInArrow(run, DIGEST)


def with_tokens(docs: DataFrame, model: str | None = None, text_col="text") -> DataFrame:
    """All columns of ``docs`` but the text, and token_ids, n_tokens and round_trip (existing columns of these names are replaced)."""
    at = docs.columns.index(text_col)
    keep = [i for i, c in enumerate(docs.columns) if c not in (text_col, "token_ids", "n_tokens", "round_trip")]
    schema = T.StructType([docs.schema.fields[i] for i in keep])
    schema = schema.add("token_ids", T.ArrayType(T.IntegerType())).add("n_tokens", T.LongType()).add("round_trip", T.BooleanType())

    def run(batches):
        codec = Codec(model)
        for batch in rows(batches):
            found = batch.column(at).to_pylist()
            ids = [codec.encode(t) for t in found]
            same = [codec.decode(x) == (t or "") for x, t in zip(ids, found)]
            ends = pa.array(np.cumsum([0, *map(len, ids)]), pa.int32())
            flat = pa.array(np.concatenate([np.empty(0, codec.width), *ids]).astype(np.int32), pa.int32())
            yield pa.RecordBatch.from_arrays([*(batch.column(i) for i in keep), pa.ListArray.from_arrays(ends, flat), pa.array([len(x) for x in ids], pa.int64()), pa.array(same, pa.bool_())], schema.names)

    return docs.mapInArrow(run, schema)
