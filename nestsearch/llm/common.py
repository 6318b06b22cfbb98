"""Shared kernels: Arrow text chunks, vectorised word spans, hashes and small Spark helpers.

All kernels work on the UTF-8 bytes of a whole chunk of documents at once (numpy), so a document is
never looped over byte by byte in Python.  Null texts are empty texts.
"""

from __future__ import annotations

import ctypes
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

U = np.uint64
MULT = U(0x9E3779B97F4A7C15 | 1)
_INV = U(pow(int(MULT), -1, 1 << 64))
CHUNK = 4 << 20
BATCH = "spark.sql.execution.arrow.maxBytesPerBatch"

#: glibc keeps freed pages for the process; elsewhere there is nothing to call.
_TRIM = getattr(ctypes.CDLL(None), "malloc_trim", None)

#: ASCII white space that separates words, by byte.
SPACE = np.zeros(256, bool)
SPACE[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = True
#: Lower-cases A-Z only.
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32


def small_batches(spark: SparkSession) -> None:
    """Arrow batches of about ``CHUNK`` bytes, where the session names no size; as large as 64 MB they lie in the JVM and in each worker."""
    if spark.conf.get(BATCH, None) is None:
        spark.conf.set(BATCH, str(CHUNK))


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    small_batches(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def docs_of(df: DataFrame) -> DataFrame:
    """doc_id and text only: other columns, clashing names included, never reach an operator."""
    return df.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))


def bucket_of(col, mod: int):
    """crc32 of the id as text, modulo ``mod``; a null id counts as the empty string."""
    return F.crc32(F.coalesce(col.cast("string"), F.lit("")).cast("binary")) % mod


def checkpoint_dir(spark: SparkSession) -> None:
    """The shared folder named in spark.checkpoint.dir; an own one only where none is set and Spark runs in one process."""
    sc = spark.sparkContext
    if sc._jsc.sc().getCheckpointDir().isEmpty():
        named = sc.getConf().get("spark.checkpoint.dir")
        if named is None and not sc.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
        sc.setCheckpointDir(named or "/tmp/nestsearch-checkpoints")


def saved(df: DataFrame) -> DataFrame:
    """Cuts the lineage by a reliable checkpoint that survives lost executors.

    The result begins a plan of its own.  A checkpoint alone keeps its plan's size estimate, the product of both sides of
    each join, and its constraints; over the rounds of a loop these become numbers of many MB on the driver.
    """
    spark = df.sparkSession
    checkpoint_dir(spark)
    kept = df.checkpoint(eager=True)
    return DataFrame(spark._jsparkSession.internalCreateDataFrame(kept._jdf.queryExecution().toRdd(), kept._jdf.schema(), False), spark)


def partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def text_buffers(batch: pa.RecordBatch, column: str = "text") -> tuple[np.ndarray, np.ndarray]:
    """Bytes and offsets (n + 1) of a string column; a null is an empty text."""
    col = batch.column(batch.schema.get_field_index(column))
    if not pa.types.is_large_string(col.type):
        col = col.cast(pa.large_string())
    if col.null_count:
        col = col.fill_null("")
    off = np.frombuffer(col.buffers()[1], np.int64)[col.offset : col.offset + len(col) + 1] if len(col) else np.zeros(1, np.int64)
    raw = col.buffers()[2]
    data = np.frombuffer(raw, np.uint8) if raw is not None and raw.size else np.zeros(0, np.uint8)
    return data[off[0] : off[-1]], off - off[0]


def chunks(batches: Iterator[pa.RecordBatch], column: str = "text", limit: int = CHUNK) -> Iterator[tuple[pa.RecordBatch, np.ndarray, np.ndarray]]:
    """Slices of batches whose text is at most ``limit`` bytes, or one longer document."""
    for batch in batches:
        if not batch.num_rows:
            continue
        data, off = text_buffers(batch, column)
        at = 0
        while at < batch.num_rows:
            to = max(at + 1, int(np.searchsorted(off, off[at] + limit, "right")) - 1)
            yield batch.slice(at, to - at), data[off[at] : off[to]], off[at : to + 1] - off[at]
            at = to
    release()


def release() -> None:
    """Gives back what a task has freed: the worker waits for other tasks beside the JVM."""
    pa.default_memory_pool().release_unused()
    if _TRIM is not None:
        _TRIM(0)


_POW: list[np.ndarray] = [np.ones(1, U), np.ones(1, U)]


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    if len(_POW[0]) < n:
        n = (n >> 18) + 1 << 18
        for i, base in enumerate((MULT, _INV)):
            a = np.full(n, base, U)
            a[0] = 1
            np.multiply.accumulate(a, out=a)
            _POW[i] = a
    return _POW[0], _POW[1]


def mix(h: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser (bijective)."""
    h = h ^ (h >> U(32))
    h *= U(0xD6E8FEB86659FD93)
    h ^= h >> U(29)
    h *= U(0xA0761D6478BD642F)
    h ^= h >> U(32)
    return h


class Table:
    """32-bit values by distinct 32-bit keys: a key lies in the first free place after its hash's."""

    def __init__(self, keys: np.ndarray, values: np.ndarray, missing):
        self.shift = 32 - max(4, int(4 * len(keys)).bit_length())
        size = 1 << 32 - self.shift
        self.key, self.value = np.zeros(size, np.uint32), np.full(size, missing, values.dtype)
        self.used = np.zeros(size, bool)
        left, at = np.arange(len(keys)), self._begin(keys)
        while len(left):
            at = np.where(self.used[at], (at + 1) & (size - 1), at)
            open_ = np.flatnonzero(~self.used[at])
            _, first = np.unique(at[open_], return_index=True)
            put = open_[first]
            self.key[at[put]], self.value[at[put]], self.used[at[put]] = keys[left[put]], values[left[put]], True
            stay = np.ones(len(left), bool)
            stay[put] = False
            left, at = left[stay], at[stay]

    def _begin(self, keys: np.ndarray) -> np.ndarray:
        mixed = keys ^ (keys >> np.uint32(15))
        mixed = mixed * np.uint32(0x9E3779B1)
        return (mixed >> np.uint32(self.shift)).astype(np.intp)

    def of(self, keys: np.ndarray) -> np.ndarray:
        """The keys' values; ``missing`` for other keys."""
        at = self._begin(keys)
        out = self.value[at]
        left = np.flatnonzero(self.key[at] != keys)
        at, last = at[left], len(self.key) - 1
        # a free place has the value for missing keys
        while len(left):
            on = self.used[at]
            left, at = left[on], at[on] + 1 & last
            out[left] = self.value[at]
            on = self.key[at] != keys[left]
            left, at = left[on], at[on]
        return out


def spans(inside: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Starts and ends of the maximal runs of ``inside``; a run never crosses a document."""
    n = len(inside)
    if not n:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    edge = np.zeros(n + 1, bool)
    edge[off] = True
    starts = np.flatnonzero(inside & (np.concatenate(([True], ~inside[:-1])) | edge[:-1]))
    ends = np.flatnonzero(inside & (np.concatenate((~inside[1:], [True])) | edge[1:])) + 1
    return starts, ends


def running_hashes(data: np.ndarray) -> np.ndarray:
    """Sums (n + 1) from which ``hashes_of`` takes the hash of any span."""
    total = np.zeros(len(data) + 1, U)
    v = data.astype(U)
    v += U(1)
    v *= _powers(len(data))[0][: len(data)]
    np.cumsum(v, dtype=U, out=total[1:])
    return total


def hashes_of(total: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """A 64-bit hash of each span's bytes."""
    if not len(starts):
        return np.zeros(0, U)
    inv = _powers(len(total) - 1)[1]
    return mix((total[ends] - total[starts]) * inv[starts] + (ends - starts).astype(U) * U(0xC2B2AE3D27D4EB4F))


def span_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """``hashes_of`` spans of ``data``."""
    return hashes_of(running_hashes(data), starts, ends) if len(starts) else np.zeros(0, U)


def per_doc(starts: np.ndarray, off: np.ndarray) -> np.ndarray:
    """Index bounds (n + 1) of each document in a list of ordered positions."""
    b = np.searchsorted(starts, off)
    b[-1] = len(starts)
    return b


def words(data: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """White-space words: starts, ends, and each document's index bounds."""
    s, e = spans(~SPACE[data], off)
    return s, e, per_doc(s, off)


def distinct(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """A span of each distinct value, for each span the number of its value, and the values' ascending hashes."""
    hashes = span_hashes(data, starts, ends)
    # the places lie in the low bits: numbers sort faster than places; should hashes differ in these bits alone, places are sorted
    low = U((1 << max(len(hashes) - 1, 0).bit_length()) - 1)
    order = (hashes & ~low) | np.arange(len(hashes), dtype=U)
    order.sort()
    order = (order & low).astype(np.int64)
    ascending = hashes[order]
    if (ascending[1:] < ascending[:-1]).any():
        order = np.argsort(hashes)
        ascending = hashes[order]
    new = np.ones(len(order), bool)
    np.not_equal(ascending[1:], ascending[:-1], out=new[1:])
    inverse = np.empty(len(order), np.int64)
    inverse[order] = np.cumsum(new) - 1
    return order[new], inverse, ascending[new]


def distinct_spans(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> tuple[list[bytes], np.ndarray, np.ndarray]:
    """The distinct spans as bytes, for each span the number of its value, and the values' hashes."""
    first, inverse, values = distinct(data, starts, ends)
    raw = data.tobytes()
    return [raw[a:b] for a, b in zip(starts[first].tolist(), ends[first].tolist(), strict=True)], inverse, values


def ragged(lengths: np.ndarray, begins: np.ndarray) -> np.ndarray:
    """Concatenated ranges begin, begin + 1, ... of the given lengths."""
    total = int(lengths.sum())
    shift = np.repeat(begins - np.concatenate(([0], np.cumsum(lengths)[:-1])), lengths)
    return shift + np.arange(total)


def segment_sum(values: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    """Sums of values[bounds[i]:bounds[i + 1]] (zero where empty)."""
    total = np.concatenate((np.zeros(1, values.dtype), np.cumsum(values)))
    return total[bounds[1:]] - total[bounds[:-1]]
