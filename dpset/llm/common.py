"""Helpers shared by the training-data operators: tables, shared storage, byte and word hashing in numpy.

Every operator reads only the columns it needs, so extra columns (and clashing names) never matter.
"""

from __future__ import annotations

import gc
import time
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dpset.operators.storage import shared_dir

#: Text is hashed in blocks of about this many bytes, which bounds the memory of a Python worker.
BLOCK_BYTES = 1 << 20

#: What separates words everywhere in this subpackage: blank and the ASCII controls 9 to 13 (``bytes.split`` agrees).
SPACES = b" \t\n\x0b\x0c\r"
WORD_PATTERN = r"[^\x20\x09-\x0D]+"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def stored_at(df: DataFrame, spark: SparkSession) -> tuple[DataFrame, str]:
    """Write a table to shared storage and read it back: lineage ends there, and a lost executor costs nothing. Also its folder."""
    path = shared_dir(spark)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path), path


def stored(df: DataFrame, spark: SparkSession) -> DataFrame:
    return stored_at(df, spark)[0]


def drop_unread(spark: SparkSession) -> None:
    """Let Spark's cleaner delete the shuffle files of plans that nothing refers to any more; else they stay until the driver happens to collect its garbage."""
    for _ in range(2):  # what the first turn lets go of holds more
        gc.collect()
        spark.sparkContext._jvm.System.gc()
        time.sleep(0.3)


# -- hashing ---------------------------------------------------------------------------------------

_GOLD = np.uint64(0x9E3779B97F4A7C15)
_M1, _M2 = np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)


def mix(x: np.ndarray | int, seed: int = 0) -> np.ndarray:
    """A 64-bit finaliser: every input bit reaches every output bit."""
    with np.errstate(over="ignore"):
        z = np.asarray(x, dtype=np.uint64) + _GOLD * np.uint64(2 * seed + 1)
        z = (z ^ (z >> np.uint64(30))) * _M1
        z = (z ^ (z >> np.uint64(27))) * _M2
        return z ^ (z >> np.uint64(31))


class Powers:
    """Powers of an odd base modulo 2**64 and of its inverse, grown on demand and kept by the worker."""

    def __init__(self, seed: int) -> None:
        self.base = int(mix(np.array([seed], dtype=np.uint64))[0]) | 1
        self.inv = pow(self.base, -1, 1 << 64)
        self.up = self.down = np.ones(1, dtype=np.uint64)

    def get(self, n: int) -> tuple[np.ndarray, np.ndarray]:
        if len(self.up) < n:
            size = max(n, 2 * len(self.up), 1 << 16)
            with np.errstate(over="ignore"):
                self.up = np.concatenate([np.ones(1, np.uint64), np.cumprod(np.full(size, self.base, np.uint64))])
                self.down = np.concatenate([np.ones(1, np.uint64), np.cumprod(np.full(size, self.inv, np.uint64))])
        return self.up, self.down


_POWERS: dict[int, Powers] = {}
_BYTE_VALUES = mix(np.arange(256), 77)
_IS_SPACE = np.zeros(256, dtype=bool)
_IS_SPACE[list(SPACES)] = True


def span_hashes(values: np.ndarray, starts: np.ndarray, ends: np.ndarray, seed: int) -> np.ndarray:
    """Position-independent 64-bit hashes of values[s:e] for each span (uint64 values, wrapping arithmetic)."""
    n = len(values)
    up, down = _POWERS.setdefault(seed, Powers(seed)).get(n + 1)
    with np.errstate(over="ignore"):
        total = np.concatenate([np.zeros(1, np.uint64), np.cumsum(values * up[:n])])
        return mix((total[ends] - total[starts]) * down[starts] + (ends - starts).astype(np.uint64), seed)


def lower_ascii(data: np.ndarray) -> np.ndarray:
    """A-Z to a-z, all other bytes unchanged."""
    return np.where((data >= 65) & (data <= 90), data + 32, data).astype(np.uint8)


def word_spans(data: np.ndarray, doc_starts: np.ndarray, doc_ends: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Start and end byte of every word in a block of documents, and the first word index of each document (plus the total).

    Documents are laid one after the other with a blank between them, so no word crosses two.
    """
    word = np.concatenate([[False], ~_IS_SPACE[data], [False]])
    edge = np.flatnonzero(word[1:] != word[:-1])
    starts, ends = edge[0::2], edge[1::2]
    return starts, ends, np.concatenate([np.searchsorted(starts, doc_starts), [len(starts)]]).astype(np.int64)


class Block:
    """Whole documents, their bytes joined by blanks: ids, data, doc_starts, doc_ends, and the caller's row numbers."""

    def __init__(self, rows: list[int], texts: list[bytes]) -> None:
        self.rows = rows
        self.data = np.frombuffer(b" ".join(texts) + b" ", dtype=np.uint8)
        sizes = np.array([len(x) for x in texts], dtype=np.int64)
        self.doc_starts = np.concatenate([[0], np.cumsum(sizes + 1)[:-1]]).astype(np.int64)
        self.doc_ends = self.doc_starts + sizes

    def words(self, lower: bool = False, seed: int = 1) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        data = lower_ascii(self.data) if lower else self.data
        starts, ends, first = word_spans(data, self.doc_starts, self.doc_ends)
        return span_hashes(_BYTE_VALUES[data], starts, ends, seed), starts, ends, first

    def byte_values(self) -> np.ndarray:
        return _BYTE_VALUES[self.data]


def texts_of(column: pa.Array) -> list[bytes]:
    """UTF-8 bytes of each text; null counts as empty."""
    return [x or b"" for x in column.cast(pa.binary()).to_pylist()]


def blocks(texts: list[bytes], size: int = BLOCK_BYTES) -> Iterator[Block]:
    """Group whole documents into blocks; a document longer than the block size is a block of its own."""
    rows: list[int] = []
    held: list[bytes] = []
    total = 0
    for i, text in enumerate(texts):
        if rows and total + len(text) > size:
            yield Block(rows, held)
            rows, held, total = [], [], 0
        rows.append(i)
        held.append(text)
        total += len(text) + 1
    if rows:
        yield Block(rows, held)


def small_batches(spark: SparkSession, rows: int = 512) -> None:
    """Let Arrow batches hold at most so many rows (a run-time setting, only ever lowered): whole texts travel in them, on both sides."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if not 0 < int(spark.conf.get(key)) <= rows:
        spark.conf.set(key, rows)


def slices(batches: Iterator[pa.RecordBatch], rows: int = 512) -> Iterator[pa.RecordBatch]:
    """Smaller record batches, so that a worker never holds the Python objects of a whole Arrow batch."""
    for batch in batches:
        for at in range(0, batch.num_rows, rows):
            yield batch.slice(at, rows)


def arrow(columns: dict) -> pa.RecordBatch:
    """A record batch from Arrow arrays or (values, type) pairs."""
    return pa.RecordBatch.from_arrays([pa.array(*c) if isinstance(c, tuple) else c for c in columns.values()], names=list(columns))


def signed(x: np.ndarray) -> np.ndarray:
    return np.ascontiguousarray(x, dtype=np.uint64).view(np.int64)


def crc_fold(column: str, folds: int):
    """crc32 of an id written as text, modulo the number of folds."""
    return F.crc32(F.col(column).cast("string").cast("binary")) % F.lit(folds)


def summed_arrays(df: DataFrame, fill, width: int, chunk: int = 1 << 14) -> np.ndarray:
    """Sum over all tasks one int64 or float64 array of a fixed width.

    fill(batches) returns the task's array. Chunks of it are shuffled and added, so the driver receives ``width`` numbers
    whatever the size of the input.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        out = fill(batches)
        parts = [(k, out[k * chunk : (k + 1) * chunk]) for k in range(-(-width // chunk))]
        parts = [(k, x) for k, x in parts if x.any()]
        if parts:
            yield pa.RecordBatch.from_arrays([pa.array([k for k, _ in parts], pa.int32()), pa.array([x.astype(np.float64).tobytes() for _, x in parts], pa.binary())], names=["k", "x"])

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, np.ndarray] = {}
        for batch in batches:
            for k, x in zip(batch["k"].to_pylist(), batch["x"].to_pylist(), strict=True):
                values = np.frombuffer(x, np.float64)
                held[k] = held[k] + values if k in held else values
        if held:
            yield pa.RecordBatch.from_arrays([pa.array(list(held), pa.int32()), pa.array([v.tobytes() for v in held.values()], pa.binary())], names=["k", "x"])

    total = np.zeros(-(-width // chunk) * chunk)
    partial = df.mapInArrow(run, "k int, x binary").repartition("k").mapInArrow(add, "k int, x binary")
    for row in partial.collect():
        at = row["k"] * chunk
        values = np.frombuffer(row["x"], np.float64)
        total[at : at + len(values)] += values
    return total[:width]
