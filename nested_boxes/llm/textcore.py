"""Shared byte-level text kernels: Arrow text buffers, word boundaries and 64-bit keys, all in numpy.

A text is its UTF-8 bytes; null counts as empty. A word is a maximal run of bytes outside the separators
(every ASCII byte that is no digit or letter), with A-Z lower-cased, so multi-byte characters are word parts.
"""

from __future__ import annotations

import ctypes
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

CHUNK_BYTES = 1 << 20
BATCH_ROWS = 500
TRIM_BYTES = 8 << 20

_U = np.uint64
_BASE = 0x9E3779B97F4A7C15 | 1
_BASE_INV = pow(_BASE, -1, 1 << 64)

_codes = np.arange(256)
IS_WORD = (_codes >= 0x80) | ((_codes >= 0x30) & (_codes <= 0x39)) | ((_codes >= 0x41) & (_codes <= 0x5A)) | ((_codes >= 0x61) & (_codes <= 0x7A))
LOWER = np.where((_codes >= 65) & (_codes <= 90), _codes + 32, _codes).astype(np.uint8)
#: For bytes.translate: lower case, and a space for every separator.
TO_WORDS = bytes(int(LOWER[c]) if IS_WORD[c] else 32 for c in range(256))

_powers: dict[int, np.ndarray] = {}


def powers(base: int, n: int) -> np.ndarray:
    """base**0 .. base**n modulo 2**64, kept for later calls."""
    have = _powers.get(base)
    if have is None or len(have) <= n:
        steps = np.full(max(n, CHUNK_BYTES) + 1, base, dtype=_U)
        steps[0] = 1
        have = _powers[base] = np.multiply.accumulate(steps)
    return have[: n + 1]


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser (two multiply-xorshift rounds)."""
    x = x ^ (x >> _U(32))
    x = x * _U(0xD6E8FEB86659FD93)
    x ^= x >> _U(32)
    x *= _U(0xD6E8FEB86659FD93)
    x ^= x >> _U(32)
    return x


class PrefixHash:
    """Polynomial hashes of any byte span of a buffer, after one pass over it."""

    def __init__(self, data: np.ndarray):
        n = len(data)
        self.sums = np.zeros(n + 1, dtype=_U)
        terms = data.astype(_U)
        terms += _U(1)
        terms *= powers(_BASE, n)[:n]
        np.cumsum(terms, out=self.sums[1:])
        self.inv = powers(_BASE_INV, n)

    def spans(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        return mix((self.sums[end] - self.sums[start]) * self.inv[start] + (end - start).astype(_U))


def text_buffer(array: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(bytes of all rows, n+1 offsets) of a string or binary array; nulls are empty."""
    if isinstance(array, pa.ChunkedArray):
        array = array.combine_chunks()
    if pa.types.is_string(array.type) or pa.types.is_large_string(array.type):
        array = array.cast(pa.large_binary() if pa.types.is_large_string(array.type) else pa.binary())
    if array.null_count:
        array = array.fill_null(b"")
    wide = pa.types.is_large_binary(array.type)
    _, offsets, data = array.buffers()
    if len(array) == 0 or offsets is None:
        return np.zeros(0, np.uint8), np.zeros(len(array) + 1, np.int64)
    at = np.frombuffer(offsets, np.int64 if wide else np.int32)[array.offset : array.offset + len(array) + 1].astype(np.int64)
    raw = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return raw[at[0] : at[-1]], at - at[0]


def trim() -> None:
    """Gives freed memory back to the system, as workers are kept for later tasks."""
    pa.default_memory_pool().release_unused()
    libc = ctypes.CDLL(None)
    if hasattr(libc, "malloc_trim"):
        libc.malloc_trim(0)


def pieces(batches: Iterator[pa.RecordBatch], column: str, most: int = CHUNK_BYTES, tidy: bool = True) -> Iterator[pa.RecordBatch]:
    """Slices of the batches with at most `most` text bytes each (a longer text is alone in its slice).

    tidy gives freed memory back now and then; users that keep large tables of small objects leave it off, as it walks over them.
    """
    since = 0
    for batch in batches:
        since += batch.nbytes
        if tidy and since > TRIM_BYTES:
            trim()
            since = 0
        _, at = text_buffer(batch.column(batch.schema.get_field_index(column)))
        i = 0
        while i < batch.num_rows:
            j = int(np.searchsorted(at, at[i] + most, side="right")) - 1
            j = min(max(j, i + 1), batch.num_rows)
            yield batch.slice(i, j - i)
            i = j
    if tidy:
        trim()


class Words:
    """The words of a slice: byte spans, 64-bit keys, and for each document the range of its words."""

    def __init__(self, data: np.ndarray, at: np.ndarray):
        word = IS_WORD[data]
        before, after = np.zeros(len(data), bool), np.zeros(len(data), bool)
        before[1:] = word[:-1]
        after[:-1] = word[1:]
        starts, ends = at[:-1][at[:-1] < at[1:]], at[1:][at[:-1] < at[1:]]
        before[starts] = False
        after[ends - 1] = False
        self.start = np.flatnonzero(word & ~before)
        self.end = np.flatnonzero(word & ~after) + 1
        self.key = PrefixHash(LOWER[data]).spans(self.start, self.end)
        self.at = np.searchsorted(self.start, at)
        self.n_docs = len(at) - 1

    def docs(self) -> np.ndarray:
        """For each word, the number of its document in the slice."""
        return np.repeat(np.arange(self.n_docs), np.diff(self.at))

    def grams(self, k: int) -> tuple[np.ndarray, np.ndarray]:
        """(first word, key) of every run of k words inside one document."""
        n = len(self.key)
        if n < k:
            return np.zeros(0, np.int64), np.zeros(0, _U)
        left = np.repeat(self.at[1:], np.diff(self.at)) - np.arange(n)
        first = np.flatnonzero(left >= k)
        total = np.zeros(len(first), dtype=_U)
        for j in range(k):
            total = total * _U(_BASE) + self.key[first + j]
        return first, mix(total)


def word_list(text: str | bytes | None) -> list[bytes]:
    """The words of one text (for short reference texts)."""
    raw = text.encode() if isinstance(text, str) else (text or b"")
    return raw.translate(TO_WORDS).split()


def word_keys(words: list[bytes]) -> np.ndarray:
    """Keys equal to those that Words gives."""
    if not words:
        return np.zeros(0, _U)
    at = np.concatenate([[0], np.cumsum([len(w) + 1 for w in words])])
    return PrefixHash(np.frombuffer(b" ".join(words) + b" ", np.uint8)).spans(at[:-1], at[1:] - 1)


def as_bytes(column: str | Column) -> Column:
    return (F.col(column) if isinstance(column, str) else column).cast("binary")


def prepare(spark: SparkSession) -> None:
    """Keeps Arrow batches small: rows can be long texts."""
    if int(spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")) > BATCH_ROWS:
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", str(BATCH_ROWS))


def fresh(frame: DataFrame, name: str) -> str:
    """The name, with as many underscores behind it as make it unlike every column's."""
    taken = {c.lower() for c in frame.columns}
    while name.lower() in taken:
        name += "_"
    return name


def named(name: str) -> Column:
    """A column by its whole name, dots and all."""
    return F.col("`" + name.replace("`", "``") + "`")


def everything(frame: DataFrame) -> list[Column]:
    return [named(c) for c in frame.columns]


def with_rest(docs: DataFrame, text: str) -> DataFrame:
    """(text, rest): the text and a struct of the other columns, for functions that need not know their names (a `rest` of nulls if there are none)."""
    others = [named(c).alias(c) for c in docs.columns if c != text]
    return docs.select(named(text).alias("text"), (F.struct(*others) if others else F.lit(None).cast("int")).alias("rest"))


def unpacked(docs: DataFrame, text: str) -> list[Column]:
    """The columns of `docs` in their order, out of (text, rest)."""
    return [(F.col("text") if c == text else F.col("rest").getField(c)).alias(c) for c in docs.columns]


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    prepare(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_folder(spark: SparkSession) -> str:
    """The folder that the session names for checkpoints. Only a local session that names none gets one of its own."""
    where = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if where is None:
        if not (spark.sparkContext.master or "").split("[")[0] == "local":
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        import atexit
        import shutil
        import tempfile

        where = tempfile.mkdtemp(prefix="nested_boxes_checkpoint_")
        atexit.register(shutil.rmtree, where, ignore_errors=True)
        spark.sparkContext.setCheckpointDir(where)
    return where


def remove_folder(spark: SparkSession, folder: str) -> None:
    """Removes a folder of our own from the shared file system."""
    path = spark._jvm.org.apache.hadoop.fs.Path(folder)
    path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


def cut(frame: DataFrame) -> DataFrame:
    """Cuts the lineage with a reliable checkpoint in the shared folder."""
    context = frame.sparkSession.sparkContext
    if context.getCheckpointDir() is None:
        context.setCheckpointDir(shared_folder(frame.sparkSession))
    return frame.checkpoint(eager=True)
