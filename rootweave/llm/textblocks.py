"""Vectorised word tables over Arrow batches of text, used by several operators.

Nulls count as empty texts. A word is a longest run of bytes outside space and
\\x09-\\x0D, so UTF-8 sequences are never cut.
"""

from __future__ import annotations

import ctypes
from collections.abc import Iterator
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
import zstandard
from pyspark.sql import DataFrame, functions as F

from ..sources.tables import plan_bytes

SEPARATOR = np.zeros(256, bool)
SEPARATOR[[0x20, *range(0x09, 0x0E)]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
U64 = np.uint64
#: Rows of at most four numbers that are broadcast; more are joined by a shuffle.
MOST_SENT = 1 << 20
_seed = np.random.default_rng(20240607)
#: Odd multipliers of the word positions of a window.
WEIGHTS = _seed.integers(1, 2**63, 64, dtype=np.uint64) * U64(2) + U64(1)


def pieces(batches: Iterator[pa.RecordBatch], text: str, most: int = 8 << 20) -> Iterator[pa.RecordBatch]:
    """The same rows in batches of at most `most` bytes of text; one longer text stands alone."""
    for batch in batches:
        size = pc.fill_null(pc.binary_length(batch.column(batch.schema.get_field_index(text))), 0).to_numpy(zero_copy_only=False)
        at, total = 0, 0
        for i, n in enumerate(size):
            if total and total + n > most:
                yield batch.slice(at, i - at)
                at, total = i, 0
            total += int(n)
        if at < batch.num_rows:
            yield batch.slice(at)


def flat(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The bytes of all texts in a row, and where each begins (one entry more than texts)."""
    texts = pc.fill_null(texts.cast(pa.large_binary()), b"")
    offsets = np.frombuffer(texts.buffers()[1], np.int64)[texts.offset : texts.offset + len(texts) + 1]
    data = texts.buffers()[2]
    data = np.frombuffer(data, np.uint8)[offsets[0] : offsets[-1]] if data is not None else np.zeros(0, np.uint8)
    return data, offsets - offsets[0]


@dataclass
class Words:
    """All words of some documents: exact codes into `dictionary`, and the first word of each document."""

    codes: np.ndarray
    dictionary: pa.Array
    first: np.ndarray  # document -> its first word; one entry more than documents
    starts: np.ndarray
    ends: np.ndarray

    def hashes(self) -> np.ndarray:
        """A 64-bit hash of each word."""
        each = np.fromiter((xxhash.xxh3_64_intdigest(w.as_buffer()) for w in self.dictionary), np.uint64, len(self.dictionary))
        return each[self.codes] if len(each) else np.zeros(0, np.uint64)


def words(data: np.ndarray, offsets: np.ndarray) -> Words:
    inside = ~SEPARATOR[data]
    edge = np.ones(len(data) + 1, bool)  # a word can't reach over it from the left
    edge[1:] = np.concatenate([~inside[:-1], [True]]) if len(data) else []
    edge[offsets] = True
    starts = np.flatnonzero(inside & edge[:-1])
    after = np.ones(len(data), bool)
    if len(data):
        after[:-1] = ~inside[1:]
    after[offsets[1:-1][offsets[1:-1] > 0] - 1] = True
    ends = np.flatnonzero(inside & after) + 1
    at = np.zeros(len(starts) + 1, np.int64)
    np.cumsum(ends - starts, out=at[1:])
    each = pa.Array.from_buffers(pa.large_binary(), len(starts), [None, pa.py_buffer(at), pa.py_buffer(np.ascontiguousarray(data[inside]))])
    coded = each.dictionary_encode()
    return Words(coded.indices.to_numpy(zero_copy_only=False).astype(np.int64), coded.dictionary, np.searchsorted(starts, offsets), starts, ends)


def mixed(x: np.ndarray) -> np.ndarray:
    """A bijective finaliser, so that every bit depends on every bit."""
    x = (x ^ (x >> U64(30))) * U64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> U64(27))) * U64(0x94D049BB133111EB)
    return x ^ (x >> U64(31))


def windows(h: np.ndarray, k: int) -> np.ndarray:
    """Hash of the k words from each word on (as many as have k words after them in the array)."""
    n = len(h) - k + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    out = h[:n] * WEIGHTS[0]
    for j in range(1, k):
        out += h[j : j + n] * WEIGHTS[j]
    return mixed(out)


def sliding_min(x: np.ndarray, width: int) -> np.ndarray:
    """Minimum of each `width` neighbours."""
    out, have = x, 1
    while have < width:
        step = min(have, width - have)
        out = np.minimum(out[: len(out) - step], out[step:])
        have += step
    return out


def pack(*arrays: np.ndarray | bytes, level: int = 1) -> bytes:
    """Arrays as one compressed string."""
    parts = [a if isinstance(a, bytes) else np.ascontiguousarray(a).tobytes() for a in arrays]
    head = np.array([len(parts), *map(len, parts)], np.int64).tobytes()
    return zstandard.ZstdCompressor(level=level).compress(b"".join([head, *parts]))


def unpack(blob: bytes) -> list[memoryview]:
    raw = memoryview(zstandard.ZstdDecompressor().decompress(blob))
    n = int(np.frombuffer(raw[:8], np.int64)[0])
    at, out = 8 * (n + 1), []
    for size in np.frombuffer(raw[8 : 8 * (n + 1)], np.int64).tolist():
        out.append(raw[at : at + size])
        at += size
    return out


@lru_cache
def _trimmer():
    try:
        return ctypes.CDLL(None).malloc_trim
    except (OSError, AttributeError):  # another C library
        return lambda _: 0


def trim() -> None:
    """Give freed memory back to the system: Python workers outlive their tasks."""
    pa.default_memory_pool().release_unused()
    _trimmer()(0)


def buckets(df, each: int, least: int = 64) -> int:
    """A number of buckets that grows with the size of df's files."""
    return max(least, min(1 << 22, plan_bytes(df) // each + 1))


def few(rows: DataFrame) -> DataFrame:
    """rows, to be broadcast if they are few enough (their number is counted)."""
    return F.broadcast(rows) if rows.count() <= MOST_SENT else rows
