"""Helpers of the training-data operators: files in the shared folder, Arrow text buffers, ragged gathers."""

from __future__ import annotations

import contextlib
import ctypes
import os
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.fs as pafs
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources.shared import fresh_path, materialise, shared_dir

__all__ = ["bit_filter", "chunks", "column", "fresh_path", "materialise", "may_hold", "open_fs", "ragged_index", "shared_dir", "table", "text_column", "trim", "utf8", "vocabulary", "write_file"]

#: Text bytes that a kernel works on at once.
CHUNK_BYTES = 4 << 20


#: Most bits of a key filter: what is broadcast is bounded (64 MB), whatever the data.
MOST_BITS = 1 << 29


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def vocabulary(name: str) -> str:
    """The file of a public tokenizer."""
    from postpress import _tokenizer_assets

    return _tokenizer_assets.path(name)


def open_fs(uri: str) -> tuple[pafs.FileSystem, str]:
    return pafs.FileSystem.from_uri(uri if "://" in uri or uri.startswith("file:") else f"file://{os.path.abspath(uri)}")


def write_file(folder: str, name: str, data_parts) -> str:
    """Write under a name of this attempt's own; only names that reach a manifest are ever read."""
    fs, base = open_fs(folder)
    fs.create_dir(base, recursive=True)
    own = f"{name}-{uuid.uuid4().hex}"
    with fs.open_output_stream(f"{base}/{own}", compression=None) as out:
        for part in data_parts:
            out.write(part)
    return own


def text_column(batch: pa.RecordBatch, name: str) -> pa.Array:
    """The column as strings, null as empty."""
    col = batch.column(batch.schema.get_field_index(name))
    if col.null_count:
        col = col.fill_null("")
    return col


def utf8(col: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes of all values and their n + 1 offsets, from 0."""
    if pa.types.is_large_string(col.type) or pa.types.is_large_binary(col.type):
        kind = np.int64
    else:
        kind = np.int32
    n = len(col)
    if n == 0:
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    _, off, data = col.buffers()
    offsets = np.frombuffer(off, kind)[col.offset : col.offset + n + 1].astype(np.int64)
    raw = np.frombuffer(data, np.uint8)[offsets[0] : offsets[-1]] if data is not None and len(data) else np.zeros(0, np.uint8)
    return raw, offsets - offsets[0]


def chunks(batch: pa.RecordBatch, name: str, limit: int = CHUNK_BYTES) -> Iterator[tuple[pa.RecordBatch, np.ndarray, np.ndarray]]:
    """Slices of a batch with about `limit` text bytes each (one longer text stands alone)."""
    raw, off = utf8(text_column(batch, name))
    start, n = 0, len(off) - 1
    while start < n:
        stop = max(start + 1, int(np.searchsorted(off, off[start] + limit, side="right")) - 1)
        yield batch.slice(start, stop - start), raw[off[start] : off[stop]], off[start : stop + 1] - off[start]
        start = stop


def trim() -> None:
    """Give freed memory back: a worker lives on through other operators' tasks."""
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):  # the C library may be another
        ctypes.CDLL(None).malloc_trim(0)


def ragged_index(starts: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    """starts[0], starts[0]+1, ..., for lengths[0] steps, then from starts[1] on, and so on."""
    lengths = np.asarray(lengths, np.int64)
    total = int(lengths.sum())
    if not total:
        return np.zeros(0, np.int64)
    ends = np.cumsum(lengths)
    return np.arange(total, dtype=np.int64) + np.repeat(np.asarray(starts, np.int64) - (ends - lengths), lengths)


def column(batch: pa.RecordBatch, name: str) -> pa.Array:
    return batch.column(batch.schema.get_field_index(name))


def bit_filter(keys: DataFrame, col: str, expected: int) -> tuple[bytes, int]:
    """A bit for each key modulo a power of two; at most MOST_BITS, so that its size is bounded. Built by partial sums."""
    bits = 1 << max(20, min(MOST_BITS.bit_length() - 1, (16 * max(1, expected)).bit_length()))
    k = F.col(col).bitwiseAND(F.lit(bits - 1)) + 1  # the built-in functions count values from 1
    rows = keys.groupBy(F.bitmap_bucket_number(k).alias("b")).agg(F.bitmap_construct_agg(F.bitmap_bit_position(k)).alias("m")).collect()
    data = bytearray(bits // 8)
    step = 4096
    for r in rows:
        data[(r.b - 1) * step : (r.b - 1) * step + min(step, len(data))] = bytes(r.m)[: len(data)]
    return bytes(data), bits


def may_hold(data: bytes, bits: int, keys: np.ndarray) -> np.ndarray:
    at = keys.astype(np.int64) & (bits - 1)
    # position p of a bucket is bit p % 8 of byte p / 8
    return (np.frombuffer(data, np.uint8)[at >> 3] >> (at & 7).astype(np.uint8)) & 1 == 1
