"""Vectorised word kernels over Arrow string buffers.

Words are maximal runs of bytes outside ASCII white space (space, 09-0D).
UTF-8 never holds those bytes inside a longer code point, so working on bytes
gives exactly the words of the decoded text. Each word gets a 64-bit hash that
does not depend on the batch, the chunk or the machine, computed for a whole
chunk eight bytes of every word at a time. Spans that aren't words are hashed by
a polynomial over a fixed byte table with one prefix sum (arithmetic wraps at
2**64 and the base is odd, so positions divide out exactly).
"""

from __future__ import annotations

import ctypes
import functools
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa

U64 = np.uint64
CHUNK_BYTES = 1 << 19
_BASE = 0x9E3779B97F4A7C15 | 1
_INVERSE = pow(_BASE, -1, 1 << 64)


def trim() -> None:
    """Give freed memory back to the system: Python workers stay alive between tasks."""
    pa.default_memory_pool().release_unused()
    trim_heap = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim_heap:
        trim_heap(0)


def trimmed(kernel):
    """A kernel over Arrow batches that trims the worker's memory when it ends."""

    @functools.wraps(kernel)
    def run(batches):
        try:
            yield from kernel(batches)
        finally:
            trim()

    return run


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective 64-bit finaliser; every output bit depends on every input bit."""
    x = x ^ (x >> U64(30))
    x = x * U64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> U64(27))
    x = x * U64(0x94D049BB133111EB)
    return x ^ (x >> U64(31))


def _byte_table(lower: bool) -> np.ndarray:
    codes = np.arange(256, dtype=np.uint64)
    if lower:
        codes[65:91] += U64(32)
    return mix((codes + U64(1)) * U64(0xD6E8FEB86659FD93))


_TABLES = {flag: _byte_table(flag) for flag in (False, True)}
_powers: dict[str, np.ndarray] = {}


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """The first n powers of the base and of its inverse modulo 2**64."""
    if len(_powers.get("up", ())) < n:
        size = max(n, CHUNK_BYTES + 1)
        for name, base in (("up", _BASE), ("down", _INVERSE)):
            table = np.full(size, U64(base))
            table[0] = U64(1)
            _powers[name] = np.multiply.accumulate(table)
    return _powers["up"], _powers["down"]


def string_buffers(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, offsets) of a string column without copying; a null is an empty text."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    if column.null_count:
        column = column.fill_null("" if pa.types.is_string(column.type) or pa.types.is_large_string(column.type) else b"")
    _, offsets, data = column.buffers()
    kind = np.int64 if wide else np.int32
    if offsets is None or len(column) == 0:
        return np.zeros(0, np.uint8), np.zeros(len(column) + 1, np.int64)
    offs = np.frombuffer(offsets, kind)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    raw = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    return raw, offs


def row_chunks(offsets: np.ndarray, limit: int = CHUNK_BYTES) -> Iterator[tuple[int, int]]:
    """Row ranges whose texts hold at most `limit` bytes together (one long text may exceed it)."""
    first, n = 0, len(offsets) - 1
    while first < n:
        last = int(np.searchsorted(offsets, offsets[first] + limit, side="right")) - 1
        last = min(n, max(first + 1, last))
        yield first, last
        first = last


@dataclass
class Words:
    """Words of a run of texts: byte spans (relative to `data`), text number, hash."""

    data: np.ndarray
    start: np.ndarray
    end: np.ndarray
    text: np.ndarray
    hash: np.ndarray
    n_texts: int
    bounds: np.ndarray
    lower: bool

    def first_word(self) -> np.ndarray:
        """first[i]..first[i+1] are the words of text i."""
        return np.searchsorted(self.text, np.arange(self.n_texts + 1))

    @functools.cached_property
    def prefix(self) -> np.ndarray:
        n = len(self.data)
        out = np.zeros(n + 1, np.uint64)
        np.cumsum(_TABLES[self.lower][self.data] * powers(n + 1)[0][:n], out=out[1:])
        return out

    def span_hash(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        return mix((self.prefix[end] - self.prefix[start]) * powers(len(self.prefix))[1][start])


_LEAD = np.array([(1 << (8 * k)) - 1 for k in range(8)] + [(1 << 64) - 1], np.uint64)  # the first k of eight bytes


def _word_hashes(data: np.ndarray, start: np.ndarray, size: np.ndarray, lower: bool) -> np.ndarray:
    """Hash of data[start:start+size] for each word, from its little-endian groups of eight bytes and its size."""
    padded = np.zeros(len(data) + 8, np.uint8)
    padded[: len(data)] = data
    if lower:
        padded += ((padded - np.uint8(65)) < np.uint8(26)).view(np.uint8) << np.uint8(5)
    at = np.ndarray((len(data) + 1,), "<u8", padded, strides=(1,))
    out = mix(at[start] & _LEAD[np.minimum(size, 8)] ^ (size.astype(np.uint64) * U64(_BASE)))
    done, left = 8, np.flatnonzero(size > 8)
    while len(left):
        group = at[start[left] + done] & _LEAD[np.minimum(size[left] - done, 8)]
        out[left] = mix(out[left] * U64(_BASE) + group)
        done += 8
        left = left[size[left] > done]
    return out


def words_of(data: np.ndarray, bounds: np.ndarray, lower: bool, space: np.ndarray | None = None) -> Words:
    """Words of the texts data[bounds[i]:bounds[i+1]]; texts lie one behind another from byte 0. space: other breaks than white space, by byte."""
    n = len(data)
    solid = (data != 32) & ((data - np.uint8(9)) > np.uint8(4)) if space is None else ~space.take(data)
    edge = np.ones(n + 1, bool)  # whether a word may start here, or end
    np.not_equal(solid[1:], solid[:-1], out=edge[1:-1])
    edge[bounds] = True
    start = np.flatnonzero(solid & edge[:-1])
    end = np.flatnonzero(solid & edge[1:]) + 1
    text = np.repeat(np.arange(len(bounds) - 1), np.diff(np.searchsorted(start, bounds)))
    return Words(data, start, end, text, _word_hashes(data, start, end - start, lower), len(bounds) - 1, bounds, lower)


def batches_of_words(column: pa.Array, lower: bool) -> Iterator[tuple[int, int, Words]]:
    """(first row, last row + 1, words) for chunks of a string column."""
    raw, offsets = string_buffers(column)
    for a, b in row_chunks(offsets):
        lo, hi = offsets[a], offsets[b]
        yield a, b, words_of(raw[lo:hi], offsets[a : b + 1] - lo, lower)


def run_hash(hashes: np.ndarray, k: int) -> np.ndarray:
    """Hash of each run of k consecutive entries (without regard to texts)."""
    if len(hashes) < k:
        return np.zeros(0, np.uint64)
    up, down = powers(len(hashes) + 1)
    total = np.zeros(len(hashes) + 1, np.uint64)
    np.cumsum(hashes * up[: len(hashes)], out=total[1:])
    return mix((total[k:] - total[:-k]) * down[: len(hashes) - k + 1] + U64(k))


def sort_segments(keys: np.ndarray, first: np.ndarray) -> np.ndarray:
    """Sort keys inside each segment first[i]:first[i+1], in place."""
    for a, b in zip(first[:-1].tolist(), first[1:].tolist(), strict=True):
        if b - a > 1:
            keys[a:b].sort()
    return keys


def distinct_in_segments(keys: np.ndarray, first: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct sorted keys of each segment and the new segment starts."""
    keys = sort_segments(keys, first)
    keep = np.ones(len(keys), bool)
    if len(keys):
        keep[1:] = keys[1:] != keys[:-1]
        keep[first[:-1][first[:-1] < len(keys)]] = True
    seen = np.zeros(len(keys) + 1, np.int64)
    np.cumsum(keep, out=seen[1:])
    return keys[keep], seen[first]


def list_array(values: np.ndarray, first: np.ndarray, kind: pa.DataType) -> pa.Array:
    return pa.ListArray.from_arrays(pa.array(first.astype(np.int32), pa.int32()), pa.array(values, kind))


def signed(x: np.ndarray) -> np.ndarray:
    return np.ascontiguousarray(x).view(np.int64)


def unsigned(x: np.ndarray) -> np.ndarray:
    return np.ascontiguousarray(x, dtype=np.int64).view(np.uint64)
