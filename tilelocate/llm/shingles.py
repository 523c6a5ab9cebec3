"""Word shingles of texts in numpy: words, shingle hashes, signatures.

A word is a maximal run of characters other than space and x09-x0D, A-Z lower-cased. Both are single bytes in UTF-8 and
never part of another character, so everything works on bytes. Word and shingle hashes are 64-bit sums of randomly
mapped values times powers of an odd base, mixed at the end; a document's set is its distinct 64-bit shingle hashes."""

from __future__ import annotations

from functools import lru_cache

import numpy as np

from .common import mix64, seeded

WIDTH = 5
_BASE = 0x9E3779B97F4A7C15 | 1


@lru_cache(maxsize=1)
def _tables() -> tuple[np.ndarray, np.ndarray]:
    values = seeded(11, 256)
    values[65:91] = values[97:123]
    space = np.zeros(256, bool)
    space[[32, *range(9, 14)]] = True
    values[space] = 0
    return values, space


@lru_cache(maxsize=1)
def _powers(size: int) -> tuple[np.ndarray, np.ndarray]:
    up = np.cumprod(np.full(size, _BASE, np.uint64), dtype=np.uint64)
    down = np.cumprod(np.full(size, pow(_BASE, -1, 1 << 64), np.uint64), dtype=np.uint64)
    return up, down


def words(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Hash of every word of the documents data[offsets[i]:offsets[i+1]], and each document's first word (n+1 places)."""
    values, space = _tables()
    if not len(data):
        return np.zeros(0, np.uint64), np.zeros(len(offsets), np.int64)
    size = 1 << max(16, (len(data) - 1).bit_length())
    up, down = _powers(size)
    solid = ~space[data]
    starts = solid.copy()
    starts[1:] &= ~solid[:-1]
    inner = offsets[(offsets > 0) & (offsets < len(data))]
    starts[inner] = solid[inner]
    ends = solid.copy()
    ends[:-1] &= ~solid[1:]
    ends[inner - 1] = solid[inner - 1]
    sums = np.cumsum(values[data] * up[: len(data)], dtype=np.uint64)
    s, e = np.flatnonzero(starts), np.flatnonzero(ends)
    before = np.where(s > 0, sums[np.maximum(s - 1, 0)], np.uint64(0))
    hashes = mix64((sums[e] - before) * down[s] + (e - s + 1).astype(np.uint64))
    return hashes, np.searchsorted(s, offsets)


def shingles(hashes: np.ndarray, first: np.ndarray, width: int = WIDTH) -> tuple[np.ndarray, np.ndarray]:
    """Shingle hashes of each document (not yet distinct) and each document's first (n+1 places).

    A document with fewer words than width has one shingle, its whole sequence; without words it has none."""
    n = np.diff(first)
    counts = np.where(n >= width, n - width + 1, (n > 0).astype(n.dtype))
    out_first = np.concatenate([[0], np.cumsum(counts)])
    if not out_first[-1]:
        return np.zeros(0, np.uint64), out_first
    factors = seeded(23, width) | np.uint64(1)
    padded = np.concatenate([hashes, np.zeros(width, np.uint64)])
    at = np.repeat(first[:-1] - out_first[:-1], counts) + np.arange(out_first[-1])
    total = np.zeros(len(at), np.uint64)
    for k in range(width):
        total += padded[at + k] * factors[k]
    short = np.flatnonzero((n > 0) & (n < width))
    for i in short:
        own = hashes[first[i] : first[i + 1]]
        total[out_first[i]] = np.sum(own * factors[: len(own)], dtype=np.uint64) + np.uint64(len(own))
    return mix64(total), out_first


def signatures(values: np.ndarray, first: np.ndarray, coordinates: int, seed: int = 5) -> np.ndarray:
    """Minimum of each of the hash functions over each document's shingles, as 32 bits; rows of empty sets are all ones."""
    out = np.full((len(first) - 1, coordinates), 0xFFFFFFFF, np.uint32)
    full = np.flatnonzero(np.diff(first))
    if not len(full):
        return out
    at = first[full]
    for k, factor in enumerate(seeded(seed, coordinates) | np.uint64(1)):
        out[full, k] = np.minimum.reduceat(((values * factor) >> np.uint64(32)).astype(np.uint32), at)
    return out
