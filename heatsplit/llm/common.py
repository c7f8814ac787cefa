"""Pieces that the text operators share: words, word hashes, staging of
intermediate tables in the cluster's shared folder, and per-task tools."""

from __future__ import annotations

import atexit
import functools
import re
import shutil
import tempfile
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

WORD = re.compile(r"[^\x20\x09-\x0D]+")
#: Entries of a word cache before it is emptied; bounds a Python worker's memory.
CACHE_ENTRIES = 300_000

_ASCII_LOWER = str.maketrans({c: chr(c + 32) for c in range(65, 91)})


def lower_ascii(text: str) -> str:
    """A-Z to a-z; every other code point stays as it is."""
    return text.lower() if text.isascii() else text.translate(_ASCII_LOWER)


class WordHashes(dict):
    """word -> 64-bit hash; emptied when full, so lookups never grow memory without bound."""

    def __missing__(self, word: str) -> int:
        if len(self) >= CACHE_ENTRIES:
            self.clear()
        value = self[word] = xxhash.xxh3_64_intdigest(word.encode("utf-8", "surrogatepass"))
        return value

    def of(self, words: list[str]) -> np.ndarray:
        return np.fromiter(map(self.__getitem__, words), np.uint64, len(words))


class ByteHashes(dict):
    """The same for words as UTF-8 bytes: ``bytes.split()`` cuts at exactly the white space of WORD, and ``bytes.lower()``
    changes A-Z alone, both at C speed."""

    def __missing__(self, word: bytes) -> int:
        if len(self) >= CACHE_ENTRIES:
            self.clear()
        value = self[word] = xxhash.xxh3_64_intdigest(word)
        return value

    def of(self, words: list[bytes]) -> np.ndarray:
        return np.fromiter(map(self.__getitem__, words), np.uint64, len(words))


@functools.cache
def byte_hashes() -> ByteHashes:
    """One cache for each Python worker, kept from task to task."""
    return ByteHashes()


def byte_texts(batch: pa.RecordBatch, at: int) -> list[bytes | None]:
    """A string column as UTF-8, without decoding it."""
    return batch.column(at).cast(pa.large_binary() if pa.types.is_large_string(batch.column(at).type) else pa.binary()).to_pylist()


_M1, _M2, _S = np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB), np.uint64(31)


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective 64-bit finaliser."""
    x = (x ^ (x >> np.uint64(30))) * _M1
    x = (x ^ (x >> np.uint64(27))) * _M2
    return x ^ (x >> _S)


_STEP = np.uint64(0x9E3779B97F4A7C15)


def grams(hashes: np.ndarray, n: int) -> np.ndarray:
    """64-bit hashes of all windows of n consecutive words, in order."""
    count = len(hashes) - n + 1
    if count <= 0:
        return np.empty(0, np.uint64)
    out = hashes[:count] + _STEP
    for i in range(1, n):
        out = (out * _M1) ^ (out >> np.uint64(29))
        out += hashes[i : i + count] * _M2 + _STEP
    return mix(out)


def shared_root(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir.  Where it is unset, one of our own if all run on one
    machine; on a cluster executors would each write to their own disk, so that is an error."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not found:
        if not spark.sparkContext.master.startswith("local["):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        own = tempfile.mkdtemp(prefix="heatsplit-")
        atexit.register(shutil.rmtree, own, ignore_errors=True)
        spark.conf.set("spark.checkpoint.dir", found := f"file://{own}")
    return found


def staged(frame: DataFrame, name: str, **options: str) -> DataFrame:
    """Write ``frame`` to a fresh table in the shared folder and read it back: a cut of lineage
    that survives lost executors.  ``options`` are the writer's."""
    spark = frame.sparkSession
    path = f"{shared_root(spark)}/stage-{uuid.uuid4().hex}/{name}"
    frame.write.options(**options).parquet(path)
    return spark.read.schema(frame.schema).parquet(path)


def unstage(frame: DataFrame) -> None:
    """Delete a table of ``staged`` that no later plan reads."""
    spark = frame.sparkSession
    jvm = spark._jvm
    for f in frame.inputFiles()[:1]:
        path = jvm.org.apache.hadoop.fs.Path(f).getParent()
        if "/stage-" in path.toString():
            path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def id_fold(doc_id: Column) -> Column:
    """crc32 of the id as text, modulo 5; a null id counts as 0."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 5, F.lit(0)).cast("int")


def texts(batch: pa.RecordBatch, column: str = "text") -> list[str | None]:
    return batch.column(column).to_pylist()


def rows(batches: Iterator[pa.RecordBatch], most: int = 512) -> Iterator[pa.RecordBatch]:
    """The same rows in batches of at most ``most``, so that long texts never pile up as Python objects."""
    for batch in batches:
        for at in range(0, batch.num_rows, most):
            yield batch.slice(at, most)
