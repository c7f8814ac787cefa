"""Token ids as files of range-coded blocks.

Documents are tokenised with a published vocabulary, an end id is appended, and
runs of documents in ascending id order form blocks.  A frequency table shared
by all blocks drives a static range asymmetric numeral coder whose lanes are
interleaved; every block is independent, has a checksum and holds checkpoints
(lane states and stream offset) from which decoding can start in parallel.

File format: a Parquet folder with one ``segment=k`` part per range of ids; a
row is a block (first position in the segment, document ids, lengths, payload)
and blocks are in ascending order.  The table of frequencies lies beside it.
Payload, little-endian: ``<4sBBIIIII`` magic, version, log2 of the table's total, lanes,
ids, rows between checkpoints, words, checkpoints; states of all lanes (u64); for each
checkpoint the word offset (u32) and the states; words (u32); xxh64 of the ids.

Defined cases: null text is empty (only the end id); null ids come first; rows
with equal ids stay in a fixed order (by text); an empty table gives no blocks
and an empty result.  Only the id and text columns are read.
"""

from __future__ import annotations

import functools
import json
import os
import struct
import unicodedata
import uuid
import zlib
from array import array

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import rows, shared_root, staged, unstage
from .packed import BLOBS, by_bucket, dealt, gathered, to_driver

BITS, LANES, BLOCK, CHECK_ROWS = 20, 4096, 1 << 20, 128
#: Entries in each of two generations of a cache of words or stems.
GENERATION = 250_000
#: Marks that may follow a word's letters on the short way.
MARKS = b".,!?;:%&$#*|"
#: Ranges of ids in which counts are summed.
COUNT_PARTS = 16
MAGIC, VERSION, HEAD = b"hsra", 1, struct.Struct("<4sBBIIIII")
_LOW, _32 = np.uint64(1 << 31), np.uint64(32)


def default_vocabulary() -> str:
    from heatsplit import _tokenizer_assets as vocabularies

    return vocabularies.path("word_bpe_49k.json")


class Frequencies:
    """Counts scaled to a total of 2**bits, at least 1 for every id that occurs."""

    def __init__(self, ids: np.ndarray, counts: np.ndarray, bits: int = BITS):
        total = 1 << bits
        if len(ids) > total // 2:
            raise ValueError(f"{len(ids)} ids are too many for a table of 2**{bits}")
        size = int(ids.max()) + 1 if len(ids) else 1
        self.bits, self.freq = bits, np.zeros(size, np.uint64)
        if len(ids):
            scaled = np.maximum(1, np.floor(counts / counts.sum() * (total - len(ids)))).astype(np.int64)
            scaled[np.argmax(scaled)] += total - scaled.sum()
            self.freq[ids] = scaled
        self.start = np.concatenate([[0], np.cumsum(self.freq)[:-1]]).astype(np.uint64)
        self.symbol = np.repeat(np.arange(size, dtype=np.uint32), self.freq.astype(np.int64))


def encode_block(ids: np.ndarray, table: Frequencies, lanes: int = LANES, check_rows: int = CHECK_ROWS) -> bytes:
    """Range-code ids; id i goes to lane i % lanes."""
    ids, bits = np.asarray(ids), np.uint64(table.bits)
    n, n_rows = len(ids), -(-len(ids) // lanes)
    if n and (ids.max() >= len(table.freq) or not table.freq[ids].all()):
        raise ValueError("an id isn't in the frequency table")
    state, words, checks, held = np.full(lanes, _LOW), [], [], 0
    limit_shift = np.uint64(63 - table.bits)
    for row in range(n_rows - 1, -1, -1):
        a, b = row * lanes, min(n, row * lanes + lanes)
        part, x = ids[a:b], state[: b - a]
        f = table.freq[part]
        over = x >= (f << limit_shift)
        if over.any():
            words.append((x[over] & np.uint64(0xFFFFFFFF)).astype("<u4"))
            held += len(words[-1])
            x = np.where(over, x >> _32, x)
        q = x // f
        state[: b - a] = (q << bits) + (x - q * f) + table.start[part]
        if row and row % check_rows == 0:
            checks.append((held, state.copy()))
    out = [HEAD.pack(MAGIC, VERSION, table.bits, lanes, n, check_rows, held, len(checks)), state.astype("<u8").tobytes()]
    for at, x in reversed(checks):
        out += [struct.pack("<I", held - at), x.astype("<u8").tobytes()]
    out += [w.tobytes() for w in reversed(words)]
    out.append(struct.pack("<Q", xxhash.xxh64_intdigest(ids.astype("<u4").tobytes())))
    return b"".join(out)


class Block:
    """A payload, for decoding as a whole or between two checkpoints."""

    def __init__(self, payload: bytes):
        magic, version, self.bits, self.lanes, self.n, self.check_rows, n_words, n_checks = HEAD.unpack_from(payload)
        if (magic, version) != (MAGIC, VERSION):
            raise ValueError("not a block of this format")
        at, width = HEAD.size, 8 * self.lanes
        self.points = [(0, np.frombuffer(payload, "<u8", self.lanes, at))]
        at += width
        for _ in range(n_checks):
            self.points.append((struct.unpack_from("<I", payload, at)[0], np.frombuffer(payload, "<u8", self.lanes, at + 4)))
            at += 4 + width
        self.words = np.frombuffer(payload, "<u4", n_words, at)
        self.checksum = struct.unpack_from("<Q", payload, at + 4 * n_words)[0]

    def part(self, k: int, table: Frequencies) -> np.ndarray:
        """The ids between checkpoint k and the next, alone."""
        lanes, bits, mask = self.lanes, np.uint64(table.bits), np.uint64((1 << table.bits) - 1)
        at, state = self.points[k][0], self.points[k][1].astype(np.uint64)
        first = k * self.check_rows
        last = min(-(-self.n // lanes), first + self.check_rows)
        out = np.empty(min(self.n, last * lanes) - first * lanes, np.uint32)
        for row in range(first, last):
            a, b = row * lanes, min(self.n, row * lanes + lanes)
            x = state[: b - a]
            slot = x & mask
            s = table.symbol[slot]
            out[a - first * lanes : b - first * lanes] = s
            x = table.freq[s] * (x >> bits) + slot - table.start[s]
            low = x < _LOW
            k_low = int(np.count_nonzero(low))
            if k_low:
                x[low] = (x[low] << _32) | self.words[at : at + k_low]
                at += k_low
            state[: b - a] = x
        return out

    def decode(self, table: Frequencies) -> np.ndarray:
        ids = np.concatenate([self.part(k, table) for k in range(len(self.points))])
        if xxhash.xxh64_intdigest(ids.astype("<u4").tobytes()) != self.checksum:
            raise ValueError("a block's checksum is wrong")
        return ids


def _letters_of_bytes() -> dict[int, str]:
    """The byte-level alphabet: printable bytes stand for themselves, the others are numbered from 256."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    others = iter(range(256, 512))
    return {b: chr(b if b in plain else next(others)) for b in range(256)}


class WordIds(dict):
    """word (UTF-8) -> ids as bytes.  The vocabulary drops white space, so a text's ids are its words' ids in turn.

    A word of letters with marks after it is its lower-cased letters' ids and the marks'; letters go to the
    library's merge model directly, all other words through its whole chain of normaliser, splitter and model."""

    def __init__(self, vocabulary: str):
        super().__init__()
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(vocabulary)
        self.model = self.tokenizer.model
        self.width = "<u2" if self.tokenizer.get_vocab_size(with_added_tokens=True) <= 1 << 16 else "<u4"
        #: What was used lately survives a full cache as the older generation.
        self.older: dict[bytes, bytes] = {}
        self.stems: dict[bytes, bytes] = {}
        self.older_stems: dict[bytes, bytes] = {}
        self.code = "H" if self.width == "<u2" else "I"
        self.alphabet = _letters_of_bytes()
        #: The short way is taken only with a vocabulary for which it is known to be the same.
        chain = json.loads(self.tokenizer.to_str())
        kinds = [x["type"] for x in (chain["normalizer"] or {}).get("normalizers", [])]
        self.short = kinds == ["NFC", "Replace", "Lowercase"] and chain["pre_tokenizer"]["type"] == "Sequence"

    def _whole(self, text: str) -> bytes:
        return np.asarray(self.tokenizer.encode(text, add_special_tokens=False).ids, self.width).tobytes()

    def _stem(self, letters: bytes) -> bytes:
        found = self.stems.get(letters)
        if found is None:
            if (found := self.older_stems.get(letters)) is None:
                text = letters.decode()
                mapped = text if letters.isascii() else "".join(map(self.alphabet.__getitem__, letters))
                found = array(self.code, [x.id for x in self.model.tokenize(mapped)]).tobytes()
            if len(self.stems) >= GENERATION:
                self.older_stems, self.stems = self.stems, {}
            self.stems[letters] = found
        return found

    def _lettered(self, word: bytes) -> bytes | None:
        """Lower-cased letters if the short way holds for the word."""
        if word.isascii():
            return word.lower() if word.isalpha() else None
        text = word.decode()
        low = text.lower()
        if low.isalpha() and len(low) == len(text) and "\u03a3" not in text and unicodedata.is_normalized("NFC", text):
            return low.encode()
        return None

    def __missing__(self, word: bytes) -> bytes:
        found = self.older.get(word)
        if found is None:
            stem = word.rstrip(MARKS)
            marks = len(word) - len(stem)
            low = self._lettered(stem) if self.short and stem and marks <= 4 else None
            if low is not None:
                found = self._stem(low) + self._mark(word[-marks:]) if marks else self._stem(low)
            else:
                found = self._whole(word.decode("utf-8", "replace"))
        if len(self) >= GENERATION:
            self.older = dict(self)
            self.clear()
        self[word] = found
        return found

    @functools.cache  # noqa: B019
    def _mark(self, mark: bytes) -> bytes:
        return self._whole(mark.decode())

    __hash__ = object.__hash__

    def encode(self, texts: pa.Array) -> list[bytes]:
        """Ids of each text, as bytes.  Arrow splits the texts at white space and numbers their distinct words; only those become
        Python objects, and the numbers pick the ids of all words at once."""
        split = pc.ascii_split_whitespace(texts.cast(pa.string()))
        per_text = pc.fill_null(pc.list_value_length(split), 0).to_numpy(zero_copy_only=False)
        coded = split.flatten().dictionary_encode()
        place = coded.indices.to_numpy()
        get = self.__getitem__
        found = [get(w) if w else b"" for w in coded.dictionary.cast(pa.binary()).to_pylist()]
        size = np.dtype(self.width).itemsize
        each = np.fromiter(map(len, found), np.int64, len(found)) // size
        ids = np.frombuffer(b"".join(found), self.width)
        first = np.cumsum(each) - each
        n = each[place]
        ends = np.cumsum(n)
        flat = ids[np.repeat(first[place] - (ends - n), n) + np.arange(ends[-1] if len(ends) else 0)].tobytes()
        upto = np.concatenate([[0], ends])[np.concatenate([[0], np.cumsum(per_text)])] * size
        return [flat[x:y] for x, y in zip(upto[:-1].tolist(), upto[1:].tolist())]


@functools.cache
def word_ids(vocabulary: str) -> WordIds:
    """One for each Python worker, kept from task to task."""
    return WordIds(vocabulary)


def _by_bytes(batches, column: int, most: int = 24 << 20):
    """The same rows in batches of about ``most`` bytes of a string column, or of one row that has more."""
    for batch in batches:
        size = pc.fill_null(pc.binary_length(batch.column(column)), 0).to_numpy(zero_copy_only=False)
        part = np.cumsum(size, dtype=np.int64) // most
        edges = [0, *(np.flatnonzero(np.diff(part)) + 1).tolist(), batch.num_rows]
        for a, b in zip(edges, edges[1:]):
            if b > a:
                yield batch.slice(a, b - a)


def tokenise(docs: DataFrame, vocabulary: str | None = None, end_id: int = 1, id_col="doc_id", text_col="text") -> DataFrame:
    """segment, doc_id, ids (little-endian, 16 bits where the vocabulary allows), in ascending id order within range-partitioned
    segments; and, marked ``counts``, rows of packed id counts for each task."""
    vocabulary = vocabulary or default_vocabulary()
    parts = max(1, int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    slim = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    ordered = slim.repartitionByRange(parts, "doc_id").sortWithinPartitions("doc_id", "text").withColumn("segment", F.spark_partition_id())

    def run(batches):
        coder = word_ids(vocabulary)
        end = np.array([end_id], coder.width).tobytes()
        total = np.zeros(0, np.int64)
        for batch in _by_bytes(batches, 1):
            ids = [x + end for x in coder.encode(batch.column(1))]
            count = np.bincount(np.frombuffer(b"".join(ids), coder.width), minlength=len(total))
            count[: len(total)] += total
            total = count
            yield pa.RecordBatch.from_arrays([batch.column(2), batch.column(0), pa.array(ids, pa.binary()), pa.array([False] * len(ids))], ["segment", "doc_id", "ids", "counts"])
        used = np.flatnonzero(total)
        for part in dealt(used % COUNT_PARTS, used.astype(np.uint64), total[used].astype(np.uint64)):
            k = part.num_rows
            yield pa.RecordBatch.from_arrays([part.column(0), pa.nulls(k, pa.int64()), part.column(1), pa.array([True] * k, pa.bool_())], ["segment", "doc_id", "ids", "counts"])

    return ordered.mapInArrow(run, "segment int, doc_id long, ids binary, counts boolean")


def frequencies(tokens: DataFrame, bits: int = BITS) -> Frequencies:
    """The shared table, from the counts that each task of ``tokenise`` left; the driver gets one number per id of the vocabulary."""

    def run(batches):
        for bucket, (ids, n) in gathered(batches):
            ids, at = np.unique(ids, return_inverse=True)
            yield from dealt(np.full(len(ids), bucket), ids, np.bincount(at, n).astype(np.uint64))

    counts = tokens.where("counts").select(F.col("segment").alias("bucket"), F.col("ids").alias("blob"))
    found = to_driver(by_bucket(counts, COUNT_PARTS).mapInArrow(run, BLOBS))
    ids, n = (np.concatenate([np.empty(0, np.uint64), *c]) for c in (zip(*found) if found else ((), ())))
    order = np.argsort(ids)
    return Frequencies(ids[order].astype(np.int64), n[order].astype(np.float64), bits)


BLOCKS = "segment int, first_doc long, n_docs int, n_tokens long, doc_ids array<long>, lengths array<int>, payload binary"


def blocks(tokens: DataFrame, table: Frequencies, width: str = "<u2", lanes: int = LANES, block: int = BLOCK) -> DataFrame:
    """Rows of BLOCKS; a block has whole documents of one segment."""
    sent = tokens.sparkSession.sparkContext.broadcast(table)

    def run(batches):
        schema = pa.schema([("segment", pa.int32()), ("first_doc", pa.int64()), ("n_docs", pa.int32()), ("n_tokens", pa.int64()), ("doc_ids", pa.list_(pa.int64())), ("lengths", pa.list_(pa.int32())), ("payload", pa.binary())])
        held, size, segment, coded = [], 0, None, sent.value

        def close():
            ids = np.frombuffer(b"".join(x for _, x in held), width)
            lengths = [len(x) // np.dtype(width).itemsize for _, x in held]
            row = [[segment], [held[0][0]], [len(held)], [len(ids)], [[d for d, _ in held]], [lengths], [encode_block(ids, coded, lanes)]]
            return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(row, schema.types)], schema=schema)

        for batch in rows(batches):
            for s, d, ids in zip(*(c.to_pylist() for c in batch.columns)):
                last = held[-1][0] if held else None
                if held and (s != segment or size >= block * np.dtype(width).itemsize or last is not None and (d is None or d < last)):
                    yield close()
                    held, size = [], 0
                segment = s
                held.append((d, ids))
                size += len(ids)
        if held:
            yield close()

    return tokens.mapInArrow(run, BLOCKS)


def write(docs: DataFrame, path: str, vocabulary: str | None = None, end_id: int = 1, id_col="doc_id", text_col="text", bits: int = BITS) -> Frequencies:
    """Tokenise ``docs`` and write the block files to ``path``; gives the table (also written to path/table)."""
    vocabulary = vocabulary or default_vocabulary()
    width = word_ids(vocabulary).width
    tokens = staged(tokenise(docs, vocabulary, end_id, id_col, text_col), "tokens")
    table = frequencies(tokens, bits)
    blocks(tokens.where("NOT counts").drop("counts"), table, width).sortWithinPartitions("segment", F.col("first_doc").asc_nulls_first()).write.partitionBy("segment").parquet(f"{path}/blocks")
    spark = docs.sparkSession
    used = np.flatnonzero(table.freq)
    spark.createDataFrame(zip(used.tolist(), table.freq[used].astype(np.int64).tolist()), "id long, freq long").coalesce(1).write.parquet(f"{path}/table")
    unstage(tokens)
    return table


DECODED = "segment int, first_doc long, place int, doc_id long, n_tokens long, ids_crc32 long"


def read(spark, path: str, table: Frequencies | None = None, with_ids: bool = False, bits: int = BITS) -> DataFrame:
    """Decode the files: a row per document with its place, length and CRC, and its ids if asked for."""
    if table is None:
        t = spark.read.parquet(f"{path}/table").toPandas().sort_values("id")  # a row per id of the vocabulary
        table = Frequencies.__new__(Frequencies)
        table.bits, table.freq = bits, np.zeros(int(t["id"].max()) + 1 if len(t) else 1, np.uint64)
        table.freq[t["id"]] = t["freq"]
        table.start = np.concatenate([[0], np.cumsum(table.freq)[:-1]]).astype(np.uint64)
        table.symbol = np.repeat(np.arange(len(table.freq), dtype=np.uint32), table.freq.astype(np.int64))
    sent = spark.sparkContext.broadcast(table)
    found = spark.read.schema("first_doc long, doc_ids array<long>, lengths array<int>, payload binary, segment int").parquet(f"{path}/blocks")

    def run(batches):
        coded = sent.value
        for batch in rows(batches, 1):
            for s, first, docs, lengths, payload in zip(*(c.to_pylist() for c in batch.columns)):
                ids = Block(payload).decode(coded).astype("<u4")
                ends = np.cumsum(lengths)
                each = np.split(ids, ends[:-1])
                cols = [[s] * len(docs), [first] * len(docs), range(len(docs)), docs, lengths, [zlib.crc32(x.tobytes()) for x in each]]
                made = [pa.array(c, t) for c, t in zip(cols, (pa.int32(), pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64()))]
                names = [x.split()[0] for x in DECODED.split(", ")]
                if with_ids:
                    made.append(pa.array([x.tolist() for x in each], pa.list_(pa.int64())))
                    names.append("ids")
                yield pa.RecordBatch.from_arrays(made, names)

    return found.select("segment", "first_doc", "doc_ids", "lengths", "payload").mapInArrow(run, DECODED + (", ids array<long>" if with_ids else ""))


def token_files(docs: DataFrame, path: str | None = None, vocabulary: str | None = None, end_id: int = 1, id_col="doc_id", text_col="text") -> DataFrame:
    """Write ``docs`` as block files and give, from the files read back: doc_id, start, n_tokens, ids_crc32."""
    spark = docs.sparkSession
    path = path or f"{shared_root(spark)}/token-files-{uuid.uuid4().hex}"
    table = write(docs, path, vocabulary, end_id, id_col, text_col)
    decoded = staged(read(spark, path, table), "decoded")
    before = Window.orderBy("segment").rowsBetween(Window.unboundedPreceding, -1)  # a row per segment
    segments = decoded.groupBy("segment").agg(F.sum("n_tokens").alias("n")).select(F.col("segment").alias("s"), F.coalesce(F.sum("n").over(before), F.lit(0)).alias("base"))
    within = Window.partitionBy("segment").orderBy(F.col("first_doc").asc_nulls_first(), "place").rowsBetween(Window.unboundedPreceding, -1)
    return (
        decoded.withColumn("before", F.coalesce(F.sum("n_tokens").over(within), F.lit(0)))
        .join(segments, F.col("segment") == F.col("s"))
        .select("doc_id", (F.col("base") + F.col("before")).alias("start"), "n_tokens", "ids_crc32")
    )
