"""Vectorised word splitting and hashing over the raw UTF-8 buffers of Arrow columns.

A word is a maximal run of bytes other than 0x20 and 0x09-0x0D, so whole texts are split
without building Python strings. Word hashes are 64-bit multiplicative (Rabin-Karp) hashes of
the bytes, each byte standing for a fixed random odd number, finished by an avalanche mix.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa

_BASE = np.uint64(0x9E3779B97F4A7C15)
_BASE_INV = np.uint64(pow(0x9E3779B97F4A7C15, -1, 1 << 64))
_BYTE_VALUE = np.random.default_rng(20240229).integers(1, 1 << 63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_IS_WORD = np.ones(256, dtype=bool)
_IS_WORD[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = False
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_powers: dict[str, np.ndarray] = {}

#: Texts are hashed in slices of about this many bytes; a single longer text is one slice.
SLICE_BYTES = 1 << 20


def _powers_of(base: np.uint64, name: str, n: int) -> np.ndarray:
    got = _powers.get(name)
    if got is None or len(got) < n:
        got = np.full(max(n, SLICE_BYTES + 1), base, dtype=np.uint64)
        got[0] = 1
        np.multiply.accumulate(got, out=got)
        if n <= 4 * SLICE_BYTES:  # what one huge text needs isn't kept
            _powers[name] = got
    return got[:n]


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective avalanche of 64-bit values."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> np.uint64(27))
    x = x * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def utf8_column(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and n+1 offsets of a string or binary column; null counts as empty."""
    if column.null_count:
        column = column.fill_null(b"" if pa.types.is_binary(column.type) else "")
    if pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type):
        kind = np.int64
    else:
        kind = np.int32
    _, offsets, data = column.buffers()
    off = np.frombuffer(offsets, dtype=kind)[column.offset : column.offset + len(column) + 1].astype(np.int64) if len(column) else np.zeros(1, np.int64)
    raw = np.frombuffer(data, dtype=np.uint8) if data is not None else np.zeros(0, np.uint8)
    return raw[off[0] : off[-1]], off - off[0]


def slices(offsets: np.ndarray):
    """Ranges [a, b) of documents whose bytes together are about SLICE_BYTES."""
    a, n = 0, len(offsets) - 1
    while a < n:
        b = int(np.searchsorted(offsets, offsets[a] + SLICE_BYTES, side="right")) - 1
        b = min(max(b, a + 1), n)
        yield a, b
        a = b


def lower(raw: np.ndarray) -> np.ndarray:
    """The bytes with A-Z in lower case."""
    return _LOWER[raw]


def words(raw: np.ndarray, offsets: np.ndarray, fold: bool, word_bytes: np.ndarray = _IS_WORD) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Start, end, hash of each word (of its lower-case form if fold), and the index of each document's first word (n+1 of them)."""
    n = len(raw)
    if n == 0:
        none = np.zeros(0, np.int64)
        return none, none, np.zeros(0, np.uint64), np.zeros(len(offsets), np.int64)
    inside = word_bytes[raw]
    edge = np.zeros(n + 1, dtype=bool)
    edge[offsets] = True
    before = np.empty(n, dtype=bool)
    before[0] = False
    before[1:] = inside[:-1]
    start = np.flatnonzero(inside & (~before | edge[:-1]))
    after = np.empty(n, dtype=bool)
    after[-1] = False
    after[:-1] = inside[1:]
    end = np.flatnonzero(inside & (~after | edge[1:])) + 1
    total = np.zeros(n + 1, dtype=np.uint64)
    values = _BYTE_VALUE[_LOWER[raw] if fold else raw]
    np.cumsum(values * _powers_of(_BASE, "up", n), out=total[1:])
    hashes = mix((total[end] - total[start]) * _powers_of(_BASE_INV, "down", n)[start])
    return start, end, hashes, np.searchsorted(start, offsets)


def window_hashes(hashes: np.ndarray, size: int) -> np.ndarray:
    """Rabin-Karp hash of each run of `size` consecutive word hashes (runs may cross documents; callers mask those)."""
    n = len(hashes)
    if n < size:
        return np.zeros(0, np.uint64)
    total = np.zeros(n + 1, dtype=np.uint64)
    np.cumsum(hashes * _powers_of(_BASE, "up", n), out=total[1:])
    return mix((total[size:] - total[:-size]) * _powers_of(_BASE_INV, "down", n)[: n - size + 1])
