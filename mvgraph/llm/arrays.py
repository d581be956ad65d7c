"""Numpy kernels shared by the text operators: digests, tokens, packed exchange between Spark tasks.

A *packed exchange* is a shuffle whose rows are ``(part INT, payload BINARY)``: a map task sorts fixed-width records by
their target partition and writes one row for each target, so 10^8 small records travel as a few thousand rows and no
row-at-a-time work is left on either side. Everything is a function of the rows alone: a lost task is run again with
the same outcome.
"""

from __future__ import annotations

import ctypes
import functools
import gc
from collections.abc import Callable, Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Long that stands for a null id inside packed records.
NO_ID = -(2**63)
#: Bytes of text that one numpy step works on; bounds the scratch memory whatever a document's length.
BLOCK = 1 << 20
_BASE = 0x9E3779B97F4A7C15 | 5
_GROUP = 1 << 22


def mix(x: np.ndarray) -> np.ndarray:
    """Bijective 64-bit scrambler."""
    x = x.astype(np.uint64, copy=True)
    x ^= x >> np.uint64(30)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


@functools.lru_cache(4)
def byte_table(seed: int = 7) -> np.ndarray:
    return np.random.default_rng(seed).integers(1, 2**63, 256, dtype=np.uint64)


_pw = [np.ones(1, np.uint64), np.ones(1, np.uint64)]


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of the digest base and of its inverse, at least n of each."""
    if len(_pw[0]) < n:
        n = max(n, BLOCK + (1 << 17))
        for k, base in enumerate((_BASE % 2**64, pow(_BASE, -1, 2**64))):
            a = np.full(n, base, np.uint64)
            a[0] = 1
            _pw[k] = np.multiply.accumulate(a)
    return _pw[0], _pw[1]


class Digest:
    """Digests of any span of a sequence of 64-bit values in constant time each (wrapping polynomial prefix sums)."""

    def __init__(self, values: np.ndarray):
        up, self.down = powers(len(values) + 1)
        self.prefix = np.zeros(len(values) + 1, np.uint64)
        np.cumsum(values * up[: len(values)], out=self.prefix[1:])

    def span(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        d = self.prefix[end]
        d -= self.prefix[start]
        d *= self.down[start]
        return mix(d + (end - start).astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93))


def tidy(run: Callable) -> Callable:
    """The same kernel; when its task ends, memory that it freed goes back to the system, for Spark keeps the worker."""

    @functools.wraps(run)
    def wrapped(batches):
        yield from run(batches)
        gc.collect()
        pa.default_memory_pool().release_unused()
        if trim := getattr(ctypes.CDLL(None), "malloc_trim", None):  # glibc
            trim(0)

    return wrapped


def small(batches: Iterable[pa.RecordBatch], rows: int = 1024) -> Iterator[pa.RecordBatch]:
    """The same rows in slices, so that no more texts than those of a slice are Python objects at a time."""
    for batch in batches:
        for i in range(0, batch.num_rows, rows):
            yield batch.slice(i, rows)


def texts(column: pa.Array) -> list[bytes]:
    """UTF-8 bytes of each text; null gives empty."""
    return [x or b"" for x in column.cast(pa.large_binary()).to_pylist()]


def ids(column: pa.Array) -> np.ndarray:
    return np.asarray(column.cast(pa.int64()).fill_null(NO_ID).to_numpy(zero_copy_only=False), dtype=np.int64)


def separators(data: np.ndarray) -> np.ndarray:
    return (data == 32) | ((data >= 9) & (data <= 13))


def word_spans(data: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Starts and ends of the maximal runs without white space."""
    edge = np.flatnonzero(np.diff(np.concatenate(([True], separators(data), [True])).astype(np.int8)))
    return edge[::2], edge[1::2]


def word_hashes(data: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts, ends and digests of words, in blocks cut at white space."""
    start, end = word_spans(data)
    out, table, i = np.empty(len(start), np.uint64), byte_table(), 0
    while i < len(start):
        j = max(i + 1, int(np.searchsorted(end, start[i] + BLOCK, "right")))
        lo, hi = int(start[i]), int(end[j - 1])
        out[i:j] = Digest(table[data[lo:hi]]).span(start[i:j] - lo, end[i:j] - lo)
        i = j
    return start, end, out


def grouped(lengths: Iterable[int], limit: int = _GROUP) -> Iterator[tuple[int, int]]:
    """Ranges of consecutive documents of about ``limit`` bytes in all; a longer one stands alone."""
    first, total, k = 0, 0, -1
    for k, n in enumerate(lengths):
        if total and total + n > limit:
            yield first, k
            first, total = k, 0
        total += n + 1
    if k >= first:
        yield first, k + 1


def partitions(spark: SparkSession) -> int:
    return max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))


def exchange(packed: DataFrame, n: int) -> DataFrame:
    """Rows (part, ...) to the task numbered part."""
    return packed.repartitionById(n, F.col("part"))


def deal(records: np.ndarray, part: np.ndarray) -> Iterator[tuple[int, bytes]]:
    """(target, bytes of its records) for each target that has any."""
    order = np.argsort(part, kind="stable")
    part, records = part[order], records[order]
    cut = np.flatnonzero(np.diff(part)) + 1
    for a, b in zip([0, *cut], [*cut, len(part)], strict=True):
        if b > a:
            yield int(part[a]), records[a:b].tobytes()


def unpack(payloads: list[bytes], dtype: np.dtype) -> np.ndarray:
    return np.frombuffer(b"".join(payloads), dtype=dtype)


def dealt(key: np.ndarray, n: int) -> np.ndarray:
    """Target of a 64-bit key; the high bits, so that sorting by key inside a target stays meaningful."""
    return ((mix(key) >> np.uint64(33)) % np.uint64(n)).astype(np.int32)


def firsts(*keys: np.ndarray) -> np.ndarray:
    """True where a row of sorted columns differs from the row before it."""
    new = np.zeros(len(keys[0]), bool)
    if len(new):
        new[0] = True
        for k in keys:
            new[1:] |= k[1:] != k[:-1]
    return new


def union_of(start: np.ndarray, end: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Disjoint maximal spans that cover the same positions; touching spans become one."""
    if not len(start):
        return start, end
    order = np.argsort(start, kind="stable")
    start, reach = start[order], np.maximum.accumulate(end[order])
    new = np.concatenate(([True], start[1:] > reach[:-1]))
    return start[new], reach[np.concatenate((np.flatnonzero(new)[1:] - 1, [len(start) - 1]))]


def key_of(doc_id: Column, text: Column) -> list[Column]:
    """What tells documents apart: the id and a checksum of the text, so that rows that share an id stay apart."""
    return [F.coalesce(doc_id.cast("long"), F.lit(NO_ID)).alias("__d"), F.crc32(F.coalesce(text, F.lit("")).cast("binary")).alias("__c")]


def bounded(df: DataFrame, limit: int) -> DataFrame:
    """df marked for broadcast if it has at most ``limit`` rows; joins give the same rows either way. Give it with its lineage cut."""
    return F.broadcast(df) if df.count() <= limit else df
