"""Quality rules from tokeniser fertility.

Public vocabularies segment each word of a text; characters per token of both,
the share of byte-fallback tokens and the entropy of the token distribution are
compared with bands that are learned per language (per script where the
language is null) and length class, because short texts vary more and have
another entropy.  Plain counting rules run beside them.

Defined cases: null text counts as a text without words; a text without words
has zero counts, null ratios and fails the base rule; repeated rows are
measured each; an empty table gives an empty result.  Only ``id_col``,
``text_col`` and ``lang_col`` are read, so other columns may have any name.
"""

from __future__ import annotations

import base64
import functools
import math
from collections import Counter
from itertools import chain, repeat

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import CACHE_ENTRIES, grams, rows, staged

SYMBOLS = "#*$%&|<>"
#: The white space between words, at which ``bytes.split()`` cuts.
SPACE = "\x20\x09\x0a\x0b\x0c\x0d"
#: Narrowest evidence on which a band is learned, and how far it reaches from the median in units of (median - low quantile).
#: A quartile stays among the ordinary documents while fewer than a quarter of them are bad.
LOW_QUANTILE, REACH, LEAST_DOCS = 0.25, 4.0, 50
#: Least such unit as a share of the median, share of byte-fallback tokens always allowed beyond the band, and bytes of a character.
LEAST_SPREAD, BYTE_SLACK, CHARACTER = 0.01, 0.05, 4
#: Bands where a language has fewer than LEAST_DOCS documents, and outer limits for all.
FALLBACK = {"min_chars_per_token": 1.0, "min_chars_per_token_2": 1.0, "max_byte_share": 0.5, "min_entropy": 0.2}
MAX_CHARS_PER_TOKEN = 12.0

METRICS = (
    "doc_id long, band string, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, "
    "n_tokens long, n_byte_tokens long, chars_per_token double, byte_share double, entropy double, chars_per_token_2 double"
)


def default_vocabularies() -> tuple[str, str]:
    from heatsplit import _tokenizer_assets as vocabularies

    return vocabularies.path("piece_bpe_32k.model"), vocabularies.path("byte_bpe_multi_50k.tiktoken")


def repeat_words(words: list[bytes], n: int = 5) -> int:
    """Words inside n-word windows that occur twice or more, the first occurrence included."""
    if len(words) <= n:
        return 0
    hashed = np.sort(grams(np.fromiter(map(hash, words), np.int64, len(words)).view(np.uint64), n))
    if (hashed[1:] != hashed[:-1]).all():  # equal windows have equal hashes, so none repeats
        return 0
    windows = list(zip(*(words[i:] for i in range(n))))
    seen, covered, end = Counter(windows), 0, 0
    for at, window in enumerate(windows):
        if seen[window] > 1:
            covered += at + n - max(at, end)
            end = at + n
    return covered


def base_counts(text: str | None) -> tuple[list[bytes], int, int, int, int]:
    """words as UTF-8, word_chars, n_symbols, n_dup_lines, n_repeat_words of a text."""
    if not text:
        return [], 0, 0, 0, 0
    words = text.encode("utf-8", "surrogatepass").split()
    lines = [line for line in text.split("\n") if line.strip(SPACE)]
    return words, len(text) - sum(map(text.count, SPACE)), sum(map(text.count, SYMBOLS)), len(lines) - len(set(lines)), repeat_words(words)


_SCRIPTS = ((0x250, "latin"), (0x400, "greek"), (0x530, "cyrillic"), (0x600, "hebrew"), (0x900, "arabic"), (0x2E80, "other"), (0xA000, "han"), (0x110000, "other"))


def script(text: str) -> str:
    """The script of most letters outside ASCII, or latin."""
    if text.isascii():
        return "latin"
    seen = Counter(next(name for end, name in _SCRIPTS if ord(c) < end) for c in text if c.isalpha())
    return max(sorted(seen), key=seen.get) if seen else "latin"


class _Pieces:
    """word as UTF-8 -> (token ids as little-endian 16-bit, tokens of the second vocabulary).

    Two generations of at most CACHE_ENTRIES words and one document's: a full one becomes the older one, from which words in use
    come back, so frequent words are not segmented again."""

    def __init__(self, model: str, ranks_file: str | None):
        import sentencepiece

        self.model = sentencepiece.SentencePieceProcessor(model_file=model)
        self.is_byte = np.array([self.model.is_byte(i) for i in range(self.model.get_piece_size())])
        self.second = None
        if ranks_file:
            from heatsplit import _tokenizer_assets as vocabularies
            import tiktoken

            with open(ranks_file, "rb") as f:
                ranks = {base64.b64decode(a): int(b) for a, b in (line.split() for line in f if line.strip())}
            self.second = tiktoken.Encoding("second", pat_str=vocabularies.PATTERN, mergeable_ranks=ranks, special_tokens={})
        self.known: dict[bytes, tuple[bytes, int]] = {}
        self.older: dict[bytes, tuple[bytes, int]] = {}

    def add(self, words: set[bytes]) -> None:
        if len(self.known) > CACHE_ENTRIES:
            self.known, self.older = {}, self.known
        known, older, fresh = self.known, self.older, []
        for w in words:
            if w not in known:
                if w in older:
                    known[w] = older[w]
                else:
                    fresh.append(w)
        if not fresh:
            return
        texts = [w.decode("utf-8", "replace") for w in fresh]
        coded = self.model.encode(texts, num_threads=1)
        ids, at = np.fromiter(chain.from_iterable(coded), "<u2").tobytes(), 0
        second = self.second.encode_ordinary if self.second else lambda word: ()
        for w, text, pieces in zip(fresh, texts, coded):
            end = at + 2 * len(pieces)
            known[w] = ids[at:end], len(second(" " + text))
            at = end


@functools.cache
def _pieces(model: str, ranks_file: str | None) -> _Pieces:
    """One for each Python worker, kept from task to task."""
    return _Pieces(model, ranks_file)


def _measure(batches, model: str, ranks_file: str | None):
    pieces, schema = _pieces(model, ranks_file), None
    for batch in rows(batches):
        out = []
        for doc_id, text, lang in zip(*(batch.column(i).to_pylist() for i in range(3))):
            words, chars, symbols, dup_lines, repeats = base_counts(text)
            row = [doc_id, lang if lang is not None else f"script:{script(text or '')}", len(words), chars, symbols, dup_lines, repeats]
            if words:
                pieces.add(set(words))
                found = list(map(pieces.known.__getitem__, words))
                ids = np.sort(np.frombuffer(b"".join([x[0] for x in found]), "<u2"), kind="stable")
                total, fallback, second = len(ids), int(np.count_nonzero(pieces.is_byte[ids])), sum([x[1] for x in found])
                edges = np.flatnonzero(ids[1:] != ids[:-1]) + 1
                share = np.diff(edges, prepend=0, append=total) / total
                entropy = float(-(share * np.log2(share)).sum()) / math.log2(total) if total > 1 else 1.0
                row += [total, fallback, chars / total, fallback / total, entropy, chars / second if second else None]
            else:
                row += [0, 0, None, None, None, None]
            out.append(row)
        names = [x.split()[0] for x in METRICS.split(", ")]
        kinds = {"long": pa.int64(), "string": pa.string(), "double": pa.float64()}
        schema = schema or pa.schema([(n, kinds[x.split()[1]]) for n, x in zip(names, METRICS.split(", "))])
        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out) if out else repeat((), len(names)), schema.types)], schema=schema)


def measures(docs: DataFrame, model: str | None = None, second: str | None = None, id_col="doc_id", text_col="text", lang_col="lang") -> DataFrame:
    """Base counts and fertility measures, a row for each row of ``docs``."""
    default = default_vocabularies()
    model, second = model or default[0], second or default[1]
    slim = docs.select(F.col(id_col).cast("long"), F.col(text_col).cast("string"), F.col(lang_col).cast("string"))
    return slim.mapInArrow(lambda batches: _measure(batches, model, second), METRICS)


MEASURES = ("chars_per_token", "chars_per_token_2", "byte_share", "entropy")


def length_class(n_tokens):
    """Binary digits of the number of tokens."""
    return F.length(F.bin(n_tokens))


def bands(measured: DataFrame) -> DataFrame:
    """Rejection bands of each language or script and length class, from exact quantiles of the measures in steps of 1/256.

    Counts are made for each step first, so one frequent language is a few thousand rows.  A length class of fewer than
    LEAST_DOCS documents takes its language's quantiles; the reach of the means of tokens then grows with 1/sqrt(length) for
    classes shorter than the language's usual one."""
    cut = lambda c: F.floor(F.col(c) * 256) / 256
    steps = (
        measured.where("n_words >= 10")
        .select("band", length_class("n_tokens").alias("length"), F.explode(F.array(*(F.struct(F.lit(c).alias("what"), cut(c).alias("v")) for c in MEASURES))).alias("x"))
        .groupBy("band", "length", "x.what", "x.v").agg(F.count("*").alias("n"))
    )
    quantiles = [
        *(F.expr(f"percentile(CASE WHEN what = '{c}' THEN v END, array({LOW_QUANTILE}, 0.5, {1 - LOW_QUANTILE}), n)").alias(c) for c in MEASURES),
        F.sum(F.when(F.col("what") == "entropy", F.col("n"))).alias("docs"),
    ]
    whole = steps.groupBy("band").agg(
        *(c.alias(f"all_{n}") for c, n in zip(quantiles, (*MEASURES, "docs"))),
        F.expr("percentile(CASE WHEN what = 'entropy' THEN length END, 0.5, n)").alias("usual"),
    )
    own, enough = F.col("docs") >= LEAST_DOCS, F.col("all_docs") >= LEAST_DOCS
    q = lambda c, i: F.when(own, F.col(c)[i]).otherwise(F.col(f"all_{c}")[i])
    unit = lambda c, i: F.greatest(F.abs(q(c, 1) - q(c, i)), LEAST_SPREAD * q(c, 1))
    wider = F.when(own, 1.0).otherwise(F.pow(F.lit(2.0), F.greatest(F.lit(0.0), F.col("usual") - F.col("length")) / 2))
    low = lambda c: q(c, 1) - REACH * wider * unit(c, 0)
    chars = lambda c: F.when(enough, F.greatest(F.lit(FALLBACK[f"min_{c}"] / 2), low(c))).otherwise(FALLBACK[f"min_{c}"]).alias(f"min_{c}")
    return steps.groupBy("band", "length").agg(*quantiles).join(whole, "band").select(
        "band", "length", chars("chars_per_token"), chars("chars_per_token_2"),
        F.when(enough, F.least(F.lit(0.9), q("byte_share", 1) + REACH * wider * unit("byte_share", 2) + BYTE_SLACK)).otherwise(FALLBACK["max_byte_share"]).alias("max_byte_share"),
        F.when(enough, low("entropy")).otherwise(FALLBACK["min_entropy"]).alias("min_entropy"),
    )


def fertility_rules(docs: DataFrame, model: str | None = None, second: str | None = None, id_col="doc_id", text_col="text", lang_col="lang") -> DataFrame:
    """Measures of every document with ``base_failed`` and ``kept``."""
    measured = staged(measures(docs, model, second, id_col, text_col, lang_col), "fertility")
    failed = (F.col("n_words") < 10) | (100 * F.col("n_repeat_words") > 20 * F.col("n_words"))
    within = (
        F.col("chars_per_token").between(F.col("min_chars_per_token"), F.lit(MAX_CHARS_PER_TOKEN))
        & (F.col("chars_per_token_2") >= F.col("min_chars_per_token_2"))
        & (F.col("n_byte_tokens") - CHARACTER <= F.col("max_byte_share") * F.col("n_tokens"))  # one character is no evidence
        & (F.col("entropy") >= F.col("min_entropy"))
    )
    return measured.withColumn("length", length_class("n_tokens")).join(bands(measured), ["band", "length"], "left").select(
        "doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words",
        failed.alias("base_failed"),
        (~failed & F.coalesce(within, F.lit(True))).alias("kept"),
        "n_tokens", "n_byte_tokens", "chars_per_token", "byte_share", "entropy", "chars_per_token_2", "band",
    )
