"""Vectorised hashing of UTF-8 bytes: words, word windows and byte windows of many texts at once.

Every hash is a difference of prefix sums modulo 2**64, so its cost doesn't depend on the length
of what is hashed.  Callers that need exact results compare the bytes of what matched.
"""

from __future__ import annotations

import numpy as np

_BASE = 0x9E3779B97F4A7C15 | 1
_INVERSE = pow(_BASE, -1, 1 << 64)
_POWERS: dict[int, np.ndarray] = {}

#: Bytes of words after A-Z are lower-cased: digits, a-z and everything beyond ASCII.
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
WORD = np.zeros(256, bool)
WORD[48:58] = WORD[97:123] = WORD[128:] = True
WORD[65:91] = True


def powers(base: int, n: int) -> np.ndarray:
    """base**0 ... base**(n-1) modulo 2**64; kept and grown as needed."""
    got = _POWERS.get(base)
    if got is None or len(got) < n:
        size = max(1 << 16, 1 << (n - 1).bit_length())
        got = np.ones(size, np.uint64)
        done = 1
        while done < size:
            got[done : 2 * done] = got[:done] * np.uint64(pow(base, done, 1 << 64))
            done *= 2
        if size > 1 << 25:  # a very long text; not worth keeping
            return got[:n]
        _POWERS[base] = got
    return got[:n]


def mix(h: np.ndarray) -> np.ndarray:
    """A bijective scrambling of 64-bit values."""
    h = h ^ (h >> np.uint64(30))
    h = h * np.uint64(0xBF58476D1CE4E5B9)
    h ^= h >> np.uint64(27)
    h *= np.uint64(0x94D049BB133111EB)
    h ^= h >> np.uint64(31)
    return h


def prefix(values: np.ndarray) -> np.ndarray:
    """Prefix sums of values[i] * base**i, with a leading zero."""
    out = np.zeros(len(values) + 1, np.uint64)
    np.cumsum((values.astype(np.uint64) + np.uint64(1)) * powers(_BASE, len(values)), out=out[1:])
    return out


def spans(sums: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """Hashes of the runs [start, end) under ``prefix``'s sums."""
    return mix((sums[ends] - sums[starts]) * powers(_INVERSE, len(sums))[starts])


def words(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts, ends (bytes) and text numbers of all words; a word never spans two texts."""
    inside = WORD[data]
    first = inside.copy()
    first[1:] &= ~inside[:-1]
    last = inside.copy()
    last[:-1] &= ~inside[1:]
    cut = offsets[1:-1]
    cut = cut[(cut > 0) & (cut < len(data))]
    first[cut] = inside[cut]
    last[cut - 1] = inside[cut - 1]
    starts, ends = np.flatnonzero(first), np.flatnonzero(last) + 1
    owner = np.searchsorted(offsets, starts, "right") - 1
    return starts, ends, owner


def word_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    return spans(prefix(LOWER[data]), starts, ends)


def windows(hashes: np.ndarray, owner: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Positions and hashes of all windows of k words that stay within one text."""
    n = len(hashes) - k + 1
    if n <= 0:
        return np.zeros(0, np.int64), np.zeros(0, np.uint64)
    at = np.flatnonzero(owner[:n] == owner[k - 1 :])
    return at, spans(prefix(hashes), at, at + k)


def hashes_of(text: bytes) -> np.ndarray:
    """The word hashes of one text."""
    data = np.frombuffer(text, np.uint8)
    s, e, _ = words(data, np.array([0, len(data)]))
    return word_hashes(data, s, e)
