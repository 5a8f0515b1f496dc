"""Shared plumbing of the training-data operators: tables in the shared folder, bounded text chunks, hashes."""

from __future__ import annotations

import ctypes
import hashlib
import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans.tables import discard, shared_dir, small, stored

__all__ = ["discard", "shared_dir", "small", "stored"]

#: Bytes of text that one numpy pass works on; a longer single text is a pass of its own.
CHUNK_BYTES = 1 << 20
#: Rows of an Arrow batch where a stored step sends whole texts to Python.
TEXT_ROWS = 1_000


def lean_worker() -> None:
    """Arrow buffers of this worker from the system's allocator, which gives freed memory back."""
    pa.set_memory_pool(pa.system_memory_pool())


def give_back() -> None:
    """Memory that the C library holds back goes to the system at the end of a task: workers stay, and there may be more of
    them than tasks."""
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim:
        trim(0)


def only(docs: DataFrame, *names: str) -> DataFrame:
    """The named columns alone, so that extra columns with clashing names do no harm."""
    return docs.select(*[docs[n] for n in names])


def crc_mod(column: str, n: int) -> Column:
    return F.crc32(F.col(column).cast("string").cast("binary")) % n


def crc_of(value: object) -> int:
    return zlib.crc32(str(value).encode())


def string_buffers(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(offsets, bytes) of a string or binary column; a null counts as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = column.fill_null(b"" if pa.types.is_binary(column.type) or pa.types.is_large_binary(column.type) else "")
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    _, offsets, data = column.buffers()
    if not len(column):
        return np.zeros(1, np.int64), np.zeros(0, np.uint8)
    offsets = np.frombuffer(offsets, np.int64 if wide else np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    data = np.frombuffer(data, np.uint8)[offsets[0] : offsets[-1]] if data is not None else np.zeros(0, np.uint8)
    return offsets - offsets[0], data


def chunks(offsets: np.ndarray, limit: int = CHUNK_BYTES) -> Iterator[tuple[int, int]]:
    """Row ranges whose texts hold at most `limit` bytes, or one longer text."""
    n, at = len(offsets) - 1, 0
    while at < n:
        to = int(np.searchsorted(offsets, offsets[at] + limit, side="right")) - 1
        to = min(n, max(at + 1, to))
        yield at, to
        at = to


def text_chunks(batches: Iterator[pa.RecordBatch], text: str = "text", limit: int = CHUNK_BYTES) -> Iterator[tuple[pa.RecordBatch, np.ndarray, np.ndarray]]:
    """(rows, offsets from 0, bytes) for each chunk of each Arrow batch."""
    lean_worker()
    for batch in batches:
        offsets, data = string_buffers(batch.column(batch.schema.get_field_index(text)))
        for a, b in chunks(offsets, limit):
            yield batch.slice(a, b - a), offsets[a : b + 1] - offsets[a], data[offsets[a] : offsets[b]]
    give_back()


def mix64(x: np.ndarray, seed: int = 0) -> np.ndarray:
    """A bijective 64-bit mixer (the finaliser of splitmix64)."""
    with np.errstate(over="ignore"):
        z = np.asarray(x, np.uint64) + np.uint64((0x9E3779B97F4A7C15 * (seed + 1)) & 0xFFFFFFFFFFFFFFFF)
        z = (z ^ (z >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
        z = (z ^ (z >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
        return z ^ (z >> np.uint64(31))


def word_spans(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(start, end, row) of each run of bytes other than blanks 0x20, 0x09-0x0D; runs never cross rows."""
    word = ~((data == 32) | ((data >= 9) & (data <= 13)))
    starts = word.copy()
    starts[1:] &= ~word[:-1]
    ends = word.copy()
    ends[:-1] &= ~word[1:]
    inner = offsets[1:-1]
    inner = inner[(inner > 0) & (inner < len(data))]
    starts[inner] |= word[inner]
    ends[inner - 1] |= word[inner - 1]
    s, e = np.flatnonzero(starts), np.flatnonzero(ends) + 1
    return s, e, np.searchsorted(offsets, s, side="right") - 1


#: Base of the polynomial hashes and its inverse modulo 2^64; seeds change the byte values, so all share the powers.
BASE = 0x5851F42D4C957F2D
INVERSE = pow(BASE, -1, 1 << 64)
_POWERS: dict[int, np.ndarray] = {}


def _powers(n: int, base: int) -> np.ndarray:
    have = _POWERS.get(base)
    if have is None or len(have) < n:
        m = max(n, CHUNK_BYTES + 1)
        with np.errstate(over="ignore"):
            have = np.cumprod(np.concatenate([np.ones(1, np.uint64), np.full(m, base, np.uint64)]))
        if m <= 2 * CHUNK_BYTES:
            _POWERS[base] = have
    return have


def span_hashes(data: np.ndarray, s: np.ndarray, e: np.ndarray, seed: int = 0) -> np.ndarray:
    """64-bit hash of each byte span, from prefix sums of a polynomial modulo 2^64 over mixed byte values."""
    with np.errstate(over="ignore"):
        table = mix64(np.arange(256), 17 + seed)
        sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum(table[data] * _powers(len(data), BASE)[: len(data)])])
        return mix64((sums[e] - sums[s]) * _powers(len(data) + 1, INVERSE)[s] + (e - s).astype(np.uint64), seed)


_MASK = np.array([(1 << 8 * k) - 1 for k in range(9)], np.uint64)


def span_names(text: np.ndarray, s: np.ndarray, e: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Two 64-bit names of each piece: together they hold all bytes of a piece up to 16, else a digest of it."""
    padded = np.concatenate([text, np.zeros(16, np.uint8)]).tobytes()
    words = np.ndarray((len(text) + 9,), np.uint64, padded, 0, (1,))
    size = e - s
    low = words[s] & _MASK[np.minimum(size, 8)]
    high = words[s + 8] & _MASK[np.clip(size - 8, 0, 8)]
    for i in np.flatnonzero(size > 16).tolist():
        low[i], high[i] = struct.unpack("<QQ", hashlib.blake2b(padded[s[i] : e[i]], digest_size=16).digest())
    with np.errstate(over="ignore"):
        high = mix64(high + size.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15))
        return np.maximum(mix64(low ^ high), np.uint64(1)), low + high * np.uint64(0xD6E8FEB86659FD93)  # a name 0 marks a free slot
