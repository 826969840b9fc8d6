"""Word and shingle hashes of whole Arrow text columns, without a Python object per word."""

from __future__ import annotations

import numpy as np

WORDS = 5
_RNG = np.random.default_rng(20240117)
#: A random number for each byte at each of a word's first NEAR places; A-Z share those of a-z. A multiplier per place in a
#: shingle.
NEAR = 64
_TABLE = _RNG.integers(0, 1 << 63, (NEAR, 256), np.uint64) * np.uint64(2) + _RNG.integers(0, 2, (NEAR, 256), np.uint64)
_TABLE[:, 65:91] = _TABLE[:, 97:123]
_TABLE = _TABLE.ravel()
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_PLACE = _RNG.integers(1, 1 << 63, 64, np.uint64) * np.uint64(2) + np.uint64(1)
IS_SPACE = np.zeros(256, bool)
IS_SPACE[[9, 10, 11, 12, 13, 32]] = True


def mix(x: np.ndarray) -> np.ndarray:
    x = x ^ (x >> np.uint64(32))
    x *= np.uint64(0xD6E8FEB86659FD93)
    x ^= x >> np.uint64(29)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(32)
    return x


def word_places(data: np.ndarray, offsets: np.ndarray, between: np.ndarray = IS_SPACE) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(start, end, first): byte places of words, runs of bytes not in between, and the number of each text's first word."""
    n = len(data)
    if not n:
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(len(offsets), np.int64)
    space = between[data]
    cut = np.zeros(n + 1, bool)
    cut[offsets] = True
    inside = ~space
    begins, ends = inside.copy(), inside.copy()
    begins[1:] &= space[:-1] | cut[1:-1]
    ends[:-1] &= space[1:] | cut[1:-1]
    start, end = np.flatnonzero(begins), np.flatnonzero(ends) + 1
    return start, end, np.searchsorted(start, offsets)


def word_hashes(data: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """A 64-bit hash per word; A-Z count as a-z. Each byte adds a random number that its place and value choose, so that no
    pattern of letters makes two words alike, as it can with a polynomial modulo 2^64."""
    n = len(data)
    kind = np.int32 if n < 1 << 31 else np.int64
    origin = np.zeros(n, kind)
    origin[start] = start
    place = np.arange(n, dtype=kind) - np.maximum.accumulate(origin)
    far = np.flatnonzero(place >= NEAR)
    at = np.minimum(place, NEAR - 1)
    at <<= 8
    at += data
    total = np.empty(n + 1, np.uint64)
    total[0] = 0
    with np.errstate(over="ignore"):
        part = _TABLE[at]
        if len(far):
            part[far] = mix((place[far].astype(np.uint64) << np.uint64(8) | _LOWER[data[far]]) ^ _TABLE[0])
        np.cumsum(part, out=total[1:])
        return mix(total[end] - total[start] + (end - start).astype(np.uint64))


def shingle_sets(data: np.ndarray, offsets: np.ndarray, words: int = WORDS) -> tuple[np.ndarray, np.ndarray]:
    """(values, bounds): the ascending distinct shingle hashes of text i are values[bounds[i]:bounds[i + 1]].

    A text of fewer words gives its whole sequence as one shingle; a text without words gives none.
    """
    start, end, first = word_places(data, offsets)
    h = word_hashes(data, start, end)
    n_texts, counts = len(offsets) - 1, np.diff(first)
    with np.errstate(over="ignore"):
        if len(h) >= words:
            rolled = h[: len(h) - words + 1] * _PLACE[0]
            for j in range(1, words):
                rolled += h[j : len(h) - words + 1 + j] * _PLACE[j]
            rolled = mix(rolled)
        else:
            rolled = np.zeros(0, np.uint64)
        parts, bounds = [], np.zeros(n_texts + 1, np.int64)
        for i in range(n_texts):
            c = counts[i]
            if c >= words:
                s = np.sort(rolled[first[i] : first[i] + c - words + 1])
                if len(s) > 1:
                    s = s[np.concatenate(([True], s[1:] != s[:-1]))]
            elif c:
                s = mix(np.array([(h[first[i] : first[i] + c] * _PLACE[:c]).sum() + _PLACE[words + c]], np.uint64))
            else:
                s = h[:0]
            parts.append(s)
            bounds[i + 1] = bounds[i] + len(s)
    return (np.concatenate(parts) if parts else h[:0]), bounds
