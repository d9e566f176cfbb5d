"""Words, hashes and shingles of many texts at once, on Arrow's own byte buffers.

A batch of texts is one run of UTF-8 bytes with offsets. Letters A-Z are lowered by a
table, word bounds come from a whitespace mask, and the hash of any byte range is read off
a prefix sum: with H[i] = sum of T[byte j] * M**j for j < i (modulo 2**64), the range
[s, e) has hash (H[e] - H[s]) * M**-s, whatever its place. Work is done in slices of
bounded size, so that memory does not follow the length of a batch.
"""

from __future__ import annotations

import ctypes
import functools
from collections.abc import Callable, Iterator
from typing import NamedTuple

import numpy as np
import pyarrow as pa

SLICE_BYTES = 1 << 20
SPACES = (0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D)
_M = 0x9E3779B97F4A7C15 | 1
_GOLD = np.uint64(0x9E3779B97F4A7C15)


def trim() -> None:
    """Give memory that is free back to the system; workers live on after their task."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):
        pass  # another C library: nothing to trim


def lean(scan: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """The same function over batches, which trims the worker's memory at its end."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        yield from scan(batches)
        trim()

    return run


def mix(x: np.ndarray) -> np.ndarray:
    """Spread the bits of 64-bit values (a bijection)."""
    x = x.astype(np.uint64, copy=True)
    x ^= x >> np.uint64(30)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


@functools.lru_cache(maxsize=None)
def _lower() -> np.ndarray:
    table = np.arange(256, dtype=np.uint8)
    table[65:91] += 32
    return table


@functools.lru_cache(maxsize=None)
def _is_space() -> np.ndarray:
    table = np.zeros(256, dtype=bool)
    table[list(SPACES)] = True
    return table


@functools.lru_cache(maxsize=None)
def _byte_values() -> np.ndarray:
    return mix((np.arange(256, dtype=np.uint64) + np.uint64(1)) * _GOLD)


@functools.lru_cache(maxsize=2)
def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """M**i and M**-i for i < n."""
    inverse = pow(_M, -1, 1 << 64)
    out = []
    for base in (_M, inverse):
        p = np.full(n, base, dtype=np.uint64)
        p[0] = 1
        out.append(np.cumprod(p))
    return out[0], out[1]


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    size = SLICE_BYTES
    while size < n:
        size *= 2
    return _powers(size)


class Slice(NamedTuple):
    """Some whole texts: lowered bytes, text bounds, and the row of the first one."""

    data: np.ndarray
    bounds: np.ndarray
    row: int


class Words(NamedTuple):
    """start, end: byte bounds of words; first: words of text i are first[i]:first[i+1]."""

    start: np.ndarray
    end: np.ndarray
    first: np.ndarray
    hash: np.ndarray


def slices(texts: pa.Array | pa.ChunkedArray, lower: bool = True, most: int = SLICE_BYTES) -> Iterator[Slice]:
    """Cut a string column into slices of about ``most`` bytes; null counts as empty."""
    if isinstance(texts, pa.ChunkedArray):
        texts = texts.combine_chunks() if texts.num_chunks != 1 else texts.chunk(0)
        if isinstance(texts, pa.ChunkedArray):
            texts = pa.concat_arrays(texts.chunks)
    if texts.null_count:
        texts = texts.fill_null("")
    n = len(texts)
    if not n:
        return
    wide = pa.types.is_large_string(texts.type)
    _, offsets, data = texts.buffers()
    offsets = np.frombuffer(offsets, dtype=np.int64 if wide else np.int32)[texts.offset : texts.offset + n + 1].astype(np.int64)
    data = np.frombuffer(data, dtype=np.uint8) if data is not None else np.zeros(0, np.uint8)
    at = 0
    while at < n:
        to = int(np.searchsorted(offsets, offsets[at] + most, side="right")) - 1
        to = min(n, max(at + 1, to))
        part = data[offsets[at] : offsets[to]]
        yield Slice(_lower()[part] if lower else part, offsets[at : to + 1] - offsets[at], at)
        at = to


def prefix_hash(data: np.ndarray) -> np.ndarray:
    """H of the module's text, one longer than ``data``."""
    out = np.zeros(len(data) + 1, dtype=np.uint64)
    np.cumsum(_byte_values()[data] * powers(len(data) + 1)[0][: len(data)], out=out[1:])
    return out


def range_hash(prefix: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """Mixed hashes of the byte ranges [start, end)."""
    return mix((prefix[end] - prefix[start]) * powers(len(prefix))[1][start])


def words(part: Slice, prefix: np.ndarray | None = None) -> Words:
    """Words of a slice: maximal runs of anything but ASCII white space within a text."""
    data, bounds = part.data, part.bounds
    inside = ~_is_space()[data]
    begins = inside.copy()
    begins[1:] &= ~inside[:-1]
    cuts = bounds[:-1][np.diff(bounds) > 0]
    begins[cuts] = inside[cuts]
    ends = inside.copy()
    ends[:-1] &= ~inside[1:]
    last = bounds[1:][np.diff(bounds) > 0] - 1
    ends[last] = inside[last]
    start, end = np.flatnonzero(begins), np.flatnonzero(ends) + 1
    first = np.searchsorted(start, bounds)
    if prefix is None:
        prefix = prefix_hash(data)
    return Words(start, end, first, range_hash(prefix, start, end))


def shingle_hashes(hashes: np.ndarray, width: int) -> np.ndarray:
    """Hash of every run of ``width`` word hashes; shorter input gives one for the whole."""
    n = len(hashes)
    if n == 0:
        return np.zeros(0, np.uint64)
    size = min(n, width)
    out = np.full(n - size + 1, np.uint64(size), dtype=np.uint64)
    for k in range(size):
        out = out * np.uint64(0xD1342543DE82EF95) + hashes[k : n - size + 1 + k]
    return mix(out)
