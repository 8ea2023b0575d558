"""Word shingles as 64-bit hashes, whole texts at a time, by array arithmetic on their bytes."""

from __future__ import annotations

import numpy as np

#: Odd multipliers and the base of the rolling hash; any fixed odd values do.
BASE = 0x9E3779B97F4A7C15 | 1
MIX_A, MIX_B = 0xBF58476D1CE4E5B9, 0x94D049BB133111EB
_MASK = (1 << 64) - 1
#: Bytes of a text that are hashed at a time, so that a very long one needs no more memory.
STRIDE = 1 << 20


def mix(x: np.ndarray) -> np.ndarray:
    """A one-to-one scramble of 64-bit values."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(MIX_A)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(MIX_B)
    return x ^ (x >> np.uint64(31))


_SPACE = np.zeros(256, dtype=bool)
_SPACE[[0x20, *range(0x09, 0x0E)]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_VALUE = mix((np.arange(256, dtype=np.uint64) + np.uint64(1)) * np.uint64(BASE))[_LOWER]
_POWER: list[np.ndarray] = []


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    if not _POWER or len(_POWER[0]) < n:
        size = max(n, 1 << 16)
        base, back = np.full(size, BASE, np.uint64), np.full(size, pow(BASE, -1, 1 << 64), np.uint64)
        base[0] = back[0] = 1
        _POWER[:] = [np.multiply.accumulate(base), np.multiply.accumulate(back)]
    return _POWER[0], _POWER[1]


def _hash_words(raw: np.ndarray) -> np.ndarray:
    space = _SPACE[raw]
    edge = np.flatnonzero(np.diff(np.concatenate(([True], space, [True])).astype(np.int8)))
    start, end = edge[::2], edge[1::2]
    if not len(start):
        return np.empty(0, np.uint64)
    power, back = _powers(len(raw) + 1)
    total = np.concatenate((np.zeros(1, np.uint64), np.cumsum(_VALUE[raw] * power[: len(raw)])))
    return mix((total[end] - total[start]) * back[start])


def word_hashes(text: str) -> np.ndarray:
    """One hash a word ``[^\\x20\\x09-\\x0D]+``, letters A-Z lower-cased, in order."""
    data = text.encode()
    raw = np.frombuffer(data, np.uint8)
    if len(raw) <= STRIDE:
        return _hash_words(raw)
    parts, at = [], 0
    while at < len(raw):
        end = min(len(raw), at + STRIDE)
        while end < len(raw) and not _SPACE[raw[end]]:
            end += 1
        parts.append(_hash_words(raw[at:end]))
        at = end
    return np.concatenate(parts)


def shingle_set(text: str, width: int) -> np.ndarray:
    """Sorted distinct hashes of ``width`` words in a row; of the whole where there are fewer; empty without words."""
    words = word_hashes(text)
    n = len(words)
    if not n:
        return words
    span = min(width, n)
    total = np.zeros(n - span + 1, np.uint64)
    for k in range(span):
        total += words[k : n - span + 1 + k] * np.uint64(pow(BASE, 2 * k + 3, 1 << 64))
    return np.unique(mix(total + np.uint64(span)).view(np.int64))


def jaccard(a: np.ndarray, b: np.ndarray) -> tuple[int, int]:
    """Sizes of intersection and union of two sorted sets."""
    both = len(a) + len(b) - len(np.union1d(a, b))
    return both, len(a) + len(b) - both
