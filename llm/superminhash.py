"""SuperMinHash signatures, vectorised over all elements of many sets at once.

Every element walks its own pseudo-random permutation of the m slots (a lazily built
Fisher-Yates shuffle). Its j-th step offers the rank ``j + u`` (u uniform in [0, 1)) to the slot
the permutation reaches, and each slot keeps the least rank offered. Because one element never
offers two equal integer parts, ranks of different slots are negatively correlated, so the
agreement of two signatures estimates the Jaccard index with less variance than independent
minima. A set stops as soon as every slot holds a rank below the next integer part: later steps
cannot lower anything. Large sets stop after two or three steps, whatever m is.
"""

from __future__ import annotations

import numpy as np

from .textkernel import mix

_STEP = np.uint64(0xD1B54A32D192ED03)


def signatures(elements: np.ndarray, owner: np.ndarray, sets: int, m: int, seed: int = 1) -> np.ndarray:
    """Ranks (sets, m) as float64. elements: 64-bit hashes, distinct within a set; owner: index of each one's set, ascending.

    The slots of an empty set hold infinity. Memory is len(elements) * m bytes at most (m <= 256).
    """
    if not 0 < m <= 256:
        raise ValueError("1 to 256 slots")
    ranks = np.full((sets, m), np.inf)
    flat = ranks.reshape(-1)
    state = mix(elements ^ mix(np.full(1, seed, np.uint64)))
    base = owner.astype(np.int64) * m
    slots = np.empty((len(elements), m), dtype=np.uint8)
    slots[:] = np.arange(m, dtype=np.uint8)
    row = np.arange(len(elements))
    for j in range(m):
        if not len(row):
            break
        drawn = mix(state + np.array([j + 1], np.uint64) * _STEP)
        unit = (drawn >> np.uint64(12)).astype(np.float64) * 2.0**-52
        swap = j + ((mix(drawn ^ _STEP) >> np.uint64(32)) * np.uint64(m - j) >> np.uint64(32)).astype(np.int64)
        reached = slots[row, swap]
        slots[row, swap] = slots[row, j]
        np.minimum.at(flat, base + reached, unit + j)
        open_set = ranks.max(axis=1) > j + 1
        keep = open_set[base // m]
        if not keep.all():
            state, base, row = state[keep], base[keep], row[keep]
    return ranks


def band_keys(ranks: np.ndarray, rows: int) -> np.ndarray:
    """One 64-bit key (sets, m // rows) for each band of `rows` consecutive slots."""
    bits = mix(ranks.view(np.uint64))
    bands = ranks.shape[1] // rows
    keys = np.zeros((len(ranks), bands), dtype=np.uint64)
    for i in range(rows):
        keys = mix(keys + bits[:, i : bands * rows : rows] + np.uint64(i + 1))
    return mix(keys + np.arange(1, bands + 1, dtype=np.uint64) * _STEP)


def distinct_shingles(hashes: np.ndarray, first: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray]:
    """Distinct `size`-word shingle hashes of each document, ascending, and the n+1 offsets of the documents.

    A document of 1 to size-1 words has one shingle, its whole sequence; one without words has none.
    """
    docs, n = len(first) - 1, len(hashes)
    counts = np.diff(first)
    doc = np.repeat(np.arange(docs), counts)
    place = np.arange(n) - first[:-1][doc]
    shingles = np.zeros(n, np.uint64)
    for i in range(size):
        there = np.minimum(np.arange(n) + i, n - 1) if n else np.arange(0)
        inside = place + i < counts[doc]
        shingles = mix(shingles + np.where(inside, hashes[there] if n else hashes, np.uint64(0)) + np.uint64(i + 1))
    keep = place <= np.maximum(counts[doc] - size, 0)
    doc, shingles = doc[keep], shingles[keep]
    order = np.lexsort((shingles, doc))
    doc, shingles = doc[order], shingles[order]
    fresh = np.ones(len(doc), dtype=bool)
    fresh[1:] = (doc[1:] != doc[:-1]) | (shingles[1:] != shingles[:-1])
    doc, shingles = doc[fresh], shingles[fresh]
    return shingles, np.searchsorted(doc, np.arange(docs + 1))
