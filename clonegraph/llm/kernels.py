"""Vectorised hashing of words, shingles and byte windows over concatenated UTF-8 texts.

All white space here is ASCII (space and 0x09-0x0D), and A-Z are the only letters that are
lower-cased, so bytes and code points give the same words.
"""

from __future__ import annotations

import numpy as np

_rng = np.random.default_rng(20240611)
BYTE = _rng.integers(1, 1 << 63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
BASE = np.uint64(0x9E3779B97F4A7C15 | 5)
INVERSE = np.uint64(pow(int(BASE), -1, 1 << 64))
STEPS = _rng.integers(1, 1 << 63, 64, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
SPACE = np.zeros(256, bool)
SPACE[[32, 9, 10, 11, 12, 13]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
BYTE_LOWER = BYTE[LOWER]

_powers: dict[str, np.ndarray] = {}
#: Powers that a worker keeps between calls; those of longer texts are made again.
KEPT = 1 << 20


def _power(name: str, base: np.uint64, n: int) -> np.ndarray:
    """base**0 .. base**(n-1) modulo 2**64, up to ``KEPT`` of them kept for later calls."""
    have = _powers.get(name)
    if have is None or len(have) < n:
        have = np.ones(n if n > KEPT else 1 << max(16, int(n - 1).bit_length()), np.uint64)
        have[1:] = base
        have = np.cumprod(have, dtype=np.uint64)
        if n <= KEPT:
            _powers[name] = have
    return have[:n]


def mix(x: np.ndarray) -> np.ndarray:
    """Finaliser: spreads every input bit over the word."""
    x = x ^ (x >> np.uint64(33))
    x = x * np.uint64(0xFF51AFD7ED558CCD)
    x ^= x >> np.uint64(33)
    x *= np.uint64(0xC4CEB9FE1A85EC53)
    x ^= x >> np.uint64(33)
    return x


def prefix_sums(buf: np.ndarray, table: np.ndarray = BYTE) -> np.ndarray:
    """Polynomial prefix hash: entry i covers the first i bytes."""
    out = np.zeros(len(buf) + 1, np.uint64)
    np.cumsum(table[buf] * _power("up", BASE, len(buf)), out=out[1:])
    return out


def span_hash(prefix: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """Hash of each [start, end), the same wherever the bytes stand."""
    return (prefix[end] - prefix[start]) * _power("down", INVERSE, len(prefix))[start]


def words(buf: np.ndarray, offs: np.ndarray, lower: bool = True):
    """Starts, ends and hashes of all words, and the offsets of each row's words among them."""
    if not len(buf):
        none = np.zeros(0, np.int64)
        return none, none, np.zeros(0, np.uint64), np.zeros(len(offs), np.int64)
    solid = ~SPACE[buf]
    edge = np.zeros(len(buf) + 1, bool)
    edge[offs] = True
    begins = solid.copy()
    begins[1:] &= ~solid[:-1] | edge[1:-1]
    ends = solid.copy()
    ends[:-1] &= ~solid[1:] | edge[1:-1]
    start, end = np.flatnonzero(begins), np.flatnonzero(ends) + 1
    hashes = mix(span_hash(prefix_sums(buf, BYTE_LOWER if lower else BYTE), start, end))
    return start, end, hashes, np.searchsorted(start, offs)


def shingles(hashes: np.ndarray, woff: np.ndarray, k: int = 5):
    """Hashes of all k-word shingles and the offsets of each row's; a row of fewer words has the whole sequence as one."""
    n, count = len(hashes), np.diff(woff)
    if not n:
        return np.zeros(0, np.uint64), np.zeros(len(woff), np.int64)
    padded = np.concatenate([hashes, np.zeros(k, np.uint64)])
    out = np.zeros(n, np.uint64)
    short = np.flatnonzero((count > 0) & (count < k))
    partial = np.zeros(len(short), np.uint64)
    first = woff[short]
    for i in range(k):
        out += padded[i : n + i] * STEPS[i]
        partial += np.where(i < count[short], padded[first + i] * STEPS[i], np.uint64(0))
    out[first] = partial + STEPS[k + 1] * count[short].astype(np.uint64)
    row = np.repeat(np.arange(len(count)), count)
    valid = np.arange(n) + k <= woff[1:][row]
    valid[first] = True
    made = np.where(count >= k, count - k + 1, (count > 0).astype(np.int64))
    return mix(out[valid]), np.concatenate([[0], np.cumsum(made)])


def distinct(values: np.ndarray) -> np.ndarray:
    """Sorted distinct values of one row."""
    values = np.sort(values)
    return values[np.concatenate([[True], values[1:] != values[:-1]])] if len(values) else values
