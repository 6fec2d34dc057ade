"""What the operators of this folder share: shared-folder tables, Arrow buffers, text columns."""

from __future__ import annotations

import ctypes
import ctypes.util
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from perturblearn.functions.tables import materialize, shared_dir  # noqa: F401

#: Bytes of text that a Python worker handles at a time.
SLICE_BYTES = 4 << 20


def load(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def text_of(column: str | Column = "text") -> Column:
    return F.coalesce(F.col(column) if isinstance(column, str) else column, F.lit(""))


def release_memory() -> None:
    """Gives freed memory of a worker back to the system: workers live on, and an executor's share is for all of them."""
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(ctypes.util.find_library("c") or None), "malloc_trim", None)
    if trim is not None:
        trim(0)


def buffers(values: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """UTF-8 bytes of all strings and where each begins (one more for the end); null counts as empty."""
    if isinstance(values, pa.ChunkedArray):
        values = values.combine_chunks()
    if values.null_count:
        values = values.fill_null("")
    if not len(values):
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    wide = pa.types.is_large_string(values.type) or pa.types.is_large_binary(values.type)
    _, offsets, data = values.buffers()
    at = np.frombuffer(offsets, np.int64 if wide else np.int32)[values.offset : values.offset + len(values) + 1].astype(np.int64)
    raw = np.frombuffer(data, np.uint8)[at[0] : at[-1]] if data is not None else np.zeros(0, np.uint8)
    return raw, at - at[0]


def sliced(batches: Iterator[pa.RecordBatch], column: str, most: int = SLICE_BYTES) -> Iterator[tuple[pa.RecordBatch, np.ndarray, np.ndarray]]:
    """Batches cut so that each has about `most` bytes of text, or a single longer text; with their buffers."""
    for batch in batches:
        if not batch.num_rows:
            continue
        raw, at = buffers(batch.column(column))
        start = 0
        while start < batch.num_rows:
            end = max(start + 1, int(np.searchsorted(at, at[start] + most, side="right")) - 1)
            yield batch.slice(start, end - start), raw[at[start] : at[end]], at[start : end + 1] - at[start]
            start = end


def lower_ascii(raw: np.ndarray) -> np.ndarray:
    return np.where((raw >= 65) & (raw <= 90), raw + 32, raw).astype(np.uint8)


def mixed(x: np.ndarray) -> np.ndarray:
    """A 64-bit finalizer: spreads every input bit over the whole word."""
    with np.errstate(over="ignore"):
        x = x.astype(np.uint64)
        x = (x ^ (x >> np.uint64(33))) * np.uint64(0xFF51AFD7ED558CCD)
        x = (x ^ (x >> np.uint64(33))) * np.uint64(0xC4CEB9FE1A85EC53)
        return x ^ (x >> np.uint64(33))


_RUN_VALUES = mixed(np.arange(1, 257)) | np.uint64(1)
_RUN_POWERS = np.cumprod(np.full(1 << 12, 0x9E3779B97F4A7C15, np.uint64))


def run_codes(raw: np.ndarray, inside: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """64-bit codes (never 0) of the runs of bytes that are `inside`, none across texts; where each text's begin, one
    more for the end. Equal runs have equal codes everywhere."""
    begins = inside.copy()
    begins[1:] &= ~inside[:-1]
    edges = at[:-1][at[:-1] < len(raw)]
    begins[edges] = inside[edges]
    starts = np.flatnonzero(begins)
    if not len(starts):
        return np.zeros(0, np.uint64), np.zeros(len(at), np.int64)
    place = np.flatnonzero(inside)
    first = np.searchsorted(place, starts)
    sizes = np.diff(np.append(first, len(place)))
    offset = (np.arange(len(place)) - np.repeat(first, sizes)) & (len(_RUN_POWERS) - 1)
    codes = mixed(np.add.reduceat(_RUN_VALUES[raw[place]] * _RUN_POWERS[offset], first) + sizes.astype(np.uint64)) | np.uint64(1)
    return codes, np.searchsorted(starts, at)


class Lookup:
    """Places of 64-bit codes in an array of `keys`, which are different codes mixed and in order (see `keyed`): a table
    of leading bits tells where to begin, and a few steps find the rest. It takes about a byte a code beside the keys."""

    def __init__(self, keys: np.ndarray) -> None:
        codes = self.codes = keys
        self.shift = np.uint64(64 - max(1, len(codes).bit_length() - 3))
        buckets = np.arange(1 << (64 - int(self.shift)), dtype=np.uint64) << self.shift
        self.starts = np.append(np.searchsorted(codes, buckets), len(codes)).astype(np.int32 if len(codes) < 1 << 31 else np.int64)

    def places(self, codes: np.ndarray) -> np.ndarray:
        """The place of each code, -1 for those that are not there."""
        if not len(self.codes):
            return np.full(len(codes), -1, np.int64)
        codes = mixed(codes)
        bucket = (codes >> self.shift).astype(np.int64)
        found, end = self.starts.take(bucket), self.starts.take(bucket + 1)
        rest = np.flatnonzero(found < end)
        found[found >= end] = -1
        while len(rest):
            there = self.codes.take(found[rest])
            want = codes[rest]
            rest = rest[there != want]
            past = (there > want)[there != want]
            found[rest[past]] = -1
            rest = rest[~past]
            found[rest] += 1
            out = found[rest] >= end[rest]
            found[rest[out]] = -1
            rest = rest[~out]
        return found


def keyed(codes: np.ndarray, values: np.ndarray, *, mixed_already: bool = False) -> tuple[np.ndarray, np.ndarray]:
    """Codes mixed and in order, as a Lookup takes them, and their values."""
    keys = codes if mixed_already else mixed(codes)
    order = np.argsort(keys)
    return keys[order], values[order]


def summed(codes: np.ndarray, counts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Different codes in order and the sum of counts of each."""
    if not len(codes):
        return codes, counts
    order = np.argsort(codes, kind="stable")
    codes, counts = codes[order], counts[order]
    first = np.flatnonzero(np.concatenate([[True], codes[1:] != codes[:-1]]))
    return codes[first], np.add.reduceat(counts, first)
