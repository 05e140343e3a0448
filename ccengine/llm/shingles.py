"""Hashed word shingles of whole texts in NumPy, with the same result however a text is cut up for memory."""

from __future__ import annotations

import numpy as np

PIECE = 1 << 21
_WS = np.zeros(256, bool)
_WS[[9, 10, 11, 12, 13, 32]] = True
_RNG = np.random.default_rng(20240229)
_LETTER = _RNG.integers(0, 1 << 63, 256, dtype=np.uint64) | np.uint64(1)
_LETTER[65:91] = _LETTER[97:123]  # A-Z as a-z
_BASE = np.uint64(0x9E3779B97F4A7C15)
_M1, _M2 = np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)
_powers = np.ones(1, np.uint64)


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64 bits that spreads every bit."""
    x = (x ^ (x >> np.uint64(30))) * _M1
    x = (x ^ (x >> np.uint64(27))) * _M2
    return x ^ (x >> np.uint64(31))


def _power(n: int) -> np.ndarray:
    global _powers
    if _powers.size < n:
        grown = np.full(max(n, 2 * _powers.size), _BASE)
        grown[0] = 1
        _powers = np.multiply.accumulate(grown)
    return _powers


_inverses = np.ones(1, np.uint64)
_BACK = np.uint64(pow(int(_BASE), -1, 1 << 64))


def _inverse(n: int) -> np.ndarray:
    global _inverses
    if _inverses.size < n:
        grown = np.full(max(n, 2 * _inverses.size), _BACK)
        grown[0] = 1
        _inverses = np.multiply.accumulate(grown)
    return _inverses


def word_hashes(text: bytes) -> np.ndarray:
    """A hash for each word of a UTF-8 text, A-Z lower-cased. Words are the same hash at any place."""
    data = np.frombuffer(text, np.uint8)
    if data.size <= PIECE:
        return _aligned(data)
    parts, at = [], 0
    while at < data.size:
        end = min(at + PIECE, data.size)
        while end < data.size and not _WS[data[end]]:
            stop = np.flatnonzero(_WS[data[end : end + PIECE]])
            end = end + int(stop[0]) if stop.size else min(end + PIECE, data.size)
        parts.append(_aligned(data[at:end]))
        at = end
    return np.concatenate(parts)


def _aligned(data: np.ndarray) -> np.ndarray:
    """Hashes of the words of one piece: sums of letter * base^place, with the place of the word's start taken out."""
    space = _WS[data]
    edge = np.diff(np.concatenate(([True], space, [True])).astype(np.int8))
    start, end = np.flatnonzero(edge == -1), np.flatnonzero(edge == 1)
    if not start.size:
        return np.empty(0, np.uint64)
    power, inverse = _power(data.size + 1), _inverse(data.size + 1)
    sums = np.concatenate((np.zeros(1, np.uint64), np.cumsum(_LETTER[data] * power[: data.size], dtype=np.uint64)))
    return mix((sums[end] - sums[start]) * inverse[start] + (end - start).astype(np.uint64))


def shingle_set(text: str | None, width: int) -> np.ndarray:
    """Sorted distinct hashes of the runs of width words; of the whole sequence if it is shorter; empty without words."""
    words = word_hashes((text or "").encode("utf-8", "surrogatepass"))
    if not words.size:
        return words
    n = max(words.size - width + 1, 1)
    h = np.full(n, np.uint64(min(words.size, width)))
    for k in range(min(width, words.size)):
        h = mix(h * _BASE + words[k : k + n])
    return np.unique(h)


def set_fingerprint(tokens: np.ndarray) -> tuple[int, int]:
    """128 bits of a set as two signed longs."""
    with np.errstate(over="ignore"):
        a = mix(tokens * _M1).sum(dtype=np.uint64) + np.uint64(tokens.size)
        b = mix(tokens ^ _M2).sum(dtype=np.uint64) * _BASE
    both = np.array([a, b], np.uint64).view(np.int64)
    return int(both[0]), int(both[1])
