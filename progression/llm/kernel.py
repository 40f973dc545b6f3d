"""Vectorised tokenising and hashing over Arrow text buffers.

All functions work on whole UTF-8 buffers with NumPy, a few nanoseconds a byte.
Words are delimited by ASCII bytes only, so byte-level splitting is exact for
UTF-8. A word's 64-bit hash is a polynomial over random per-byte constants,
taken from prefix products, then mixed; two different words agree with a
chance near 2**-60.
"""

from __future__ import annotations

import ctypes
from collections.abc import Iterator

import numpy as np
import pyarrow as pa

U = np.uint64
_RNG = np.random.Generator(np.random.PCG64(20240229))
_BYTE = _RNG.integers(1, 2**63, 256, dtype=np.uint64) * U(2) + U(1)
_BASE = 0x9E3779B97F4A7C15 & ~7 | 5
_BASE_INV = pow(_BASE, -1, 2**64)
_STEP = [U(x) for x in (0xD6E8FEB86659FD93, 0xA0761D6478BD642F, 0xE7037ED1A0B428DB, 0x8EBC6AF09C88C6E3, 0x589965CC75374CC3)]
#: Text bytes handled at a time; a longer document makes a longer chunk.
CHUNK_BYTES = 1 << 20
#: Bits of the hashes that ``Marks`` takes.
KEY_BITS = 40
#: Powers that a worker keeps (16 bytes each).
KEPT_POWERS = 1 << 20

SPACE_WORDS = np.ones(256, bool)
SPACE_WORDS[[0x20, *range(0x09, 0x0E)]] = False
#: Digits, letters and everything outside ASCII.
ALNUM_WORDS = np.zeros(256, bool)
ALNUM_WORDS[[*range(0x30, 0x3A), *range(0x41, 0x5B), *range(0x61, 0x7B), *range(0x80, 0x100)]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[0x41:0x5B] += 32

_powers: list[np.ndarray] = [np.ones(1, U), np.ones(1, U)]


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of the base and of its inverse modulo 2**64, at least ``n`` of each; tables for very long texts are not kept."""
    if len(_powers[0]) >= n:
        return _powers[0], _powers[1]
    made = []
    for base in (_BASE, _BASE_INV):
        out = np.full(1 << (n - 1).bit_length() if n <= KEPT_POWERS else n, U(base))
        out[0] = 1
        made.append(np.multiply.accumulate(out))
    if n <= KEPT_POWERS:
        _powers[:] = made
    return made[0], made[1]


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective scramble of 64-bit values."""
    x = x ^ (x >> U(30))
    x = x * U(0xBF58476D1CE4E5B9)
    x ^= x >> U(27)
    x *= U(0x94D049BB133111EB)
    x ^= x >> U(31)
    return x


def combine(*columns: np.ndarray) -> np.ndarray:
    """One hash of several hashes in order."""
    total = columns[0] * _STEP[0]
    for k, c in enumerate(columns[1:], 1):
        total = total + mix(c + _STEP[k % 5]) * _STEP[k % 5]
    return mix(total)


def text_buffer(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """UTF-8 bytes and row offsets of a string or binary column; null counts as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = column.fill_null("" if pa.types.is_string(column.type) or pa.types.is_large_string(column.type) else b"")
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    _, off, data = column.buffers()
    offsets = np.frombuffer(off, np.int64 if wide else np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    if data is None or not len(column):
        return np.zeros(0, np.uint8), np.zeros(len(column) + 1, np.int64)
    return np.frombuffer(data, np.uint8)[offsets[0] : offsets[-1]], offsets - offsets[0]


def views(column: pa.Array, kind) -> list[np.ndarray]:
    """The rows of a binary column as arrays over its own buffer; null counts as empty."""
    data, offsets = text_buffer(column)
    return [data[a:b].view(kind) for a, b in zip(offsets[:-1].tolist(), offsets[1:].tolist(), strict=True)]


_libc = ctypes.CDLL(None)


def trim() -> None:
    """Give freed memory back to the system, so that pooled workers stay small."""
    pa.default_memory_pool().release_unused()
    if hasattr(_libc, "malloc_trim"):
        _libc.malloc_trim(0)


def chunks(column: pa.Array, limit: int = CHUNK_BYTES) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """Runs of whole rows of about ``limit`` bytes: first row, end row, bytes, offsets from 0."""
    data, offsets = text_buffer(column)
    n, at = len(offsets) - 1, 0
    while at < n:
        to = max(at + 1, int(np.searchsorted(offsets, offsets[at] + limit, "right")) - 1)
        to = min(to, n)
        yield at, to, data[offsets[at] : offsets[to]], offsets[at : to + 1] - offsets[at]
        at = to
    trim()


def words(data: np.ndarray, offsets: np.ndarray, is_word: np.ndarray, lower: bool = True):
    """Hashes, starts and ends (bytes) of all words, and for each row the index of its first word (one entry more)."""
    n = len(data)
    rows = len(offsets) - 1
    if not n:
        empty = np.zeros(0, np.int64)
        return np.zeros(0, U), empty, empty, np.zeros(rows + 1, np.int64)
    if lower:
        data = _LOWER[data]
    inside = is_word[data]
    fresh = np.zeros(n + 1, bool)
    fresh[offsets] = True
    before = np.empty(n, bool)
    before[0] = False
    before[1:] = inside[:-1]
    after = np.empty(n, bool)
    after[-1] = False
    after[:-1] = inside[1:]
    starts = np.flatnonzero(inside & (~before | fresh[:-1]))
    ends = np.flatnonzero(inside & (~after | fresh[1:])) + 1
    first = np.searchsorted(starts, offsets)
    if not len(starts):
        return np.zeros(0, U), starts, ends, first
    up, down = powers(n)
    value = np.where(is_word, _BYTE, U(0))[data]
    value *= up[:n]
    hashed = np.add.reduceat(value, starts) * down[starts]
    return mix(hashed ^ (ends - starts).astype(U)), starts, ends, first


def grams(hashes: np.ndarray, first: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all runs of ``size`` words that stay within a row, and each row's first index (one entry more)."""
    n = len(hashes)
    counts = np.maximum(np.diff(first) - (size - 1), 0)
    bounds = np.concatenate([[0], np.cumsum(counts)])
    if n < size:
        return np.zeros(0, U), bounds
    run = combine(*(hashes[k : n - size + 1 + k] for k in range(size))) if size > 1 else hashes
    last = np.repeat(first[1:], np.diff(first))
    keep = np.arange(n - size + 1) + size <= last[: n - size + 1]
    return run[keep], bounds


def row_hash(data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """One 64-bit hash for each row's bytes."""
    n = len(data)
    length = np.diff(offsets)
    out = np.zeros(len(length), U)
    some = np.flatnonzero(length)
    if len(some):
        up, down = powers(n)
        starts = offsets[:-1][some]
        out[some] = np.add.reduceat(_BYTE[data] * up[:n], starts) * down[starts]
    return mix(out ^ length.astype(U))


def pack(x: np.ndarray) -> bytes:
    """Compress whole numbers byte plane by byte plane."""
    return pa.compress(np.ascontiguousarray(x.view(np.uint8).reshape(len(x), -1).T), "zstd", asbytes=True) if len(x) else b""


def unpack(blob: bytes, kind, n: int) -> np.ndarray:
    """What ``pack`` has packed."""
    if not n:
        return np.zeros(0, kind)
    width = np.dtype(kind).itemsize
    raw = np.frombuffer(pa.decompress(blob, n * width, "zstd"), np.uint8).reshape(width, n)
    return np.ascontiguousarray(raw.T).reshape(-1).view(kind)


def gaps(keys: np.ndarray) -> bytes:
    """Sorted 64-bit numbers as packed differences."""
    return pack(np.diff(keys, prepend=U(0)))


def ungaps(blob: bytes, n: int) -> np.ndarray:
    """What ``gaps`` has packed."""
    return np.cumsum(unpack(blob, np.uint64, n), dtype=np.uint64)


class Marks:
    """A set of hashes of ``KEY_BITS`` bits: every one that was put in is known, and about one other in a thousand.

    A hash sets four bits in one word of a table that has a word for two of them.
    """

    def __init__(self, many: int):
        self.shift = U(KEY_BITS - max(4, (many // 2).bit_length()))
        self.words = np.zeros(1 << (KEY_BITS - int(self.shift)), U)

    @staticmethod
    def _bits(keys: np.ndarray) -> np.ndarray:
        spread = keys * _STEP[0]
        out = U(1) << (keys & U(63))
        for k in (58, 52, 46):
            out |= U(1) << (spread >> U(k) & U(63))
        return out

    def put(self, keys: np.ndarray) -> None:
        np.bitwise_or.at(self.words, (keys >> self.shift).astype(np.int64), self._bits(keys))

    def known(self, keys: np.ndarray) -> np.ndarray:
        """Places of those of ``keys`` that are known."""
        at = np.flatnonzero(self.words[(keys >> self.shift).view(np.int64)] >> (keys & U(63)) & U(1))
        bits = self._bits(keys[at])
        return at[self.words[(keys[at] >> self.shift).view(np.int64)] & bits == bits]
