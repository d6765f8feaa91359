"""Hashes of words and word windows of many texts at once, with NumPy."""

from __future__ import annotations

import numpy as np

_MIX1, _MIX2 = np.uint64(0xFF51AFD7ED558CCD), np.uint64(0xC4CEB9FE1A85EC53)
_BASE = np.uint64(0x9E3779B97F4A7C15)
_S33 = np.uint64(33)
_powers = np.ones(1, np.uint64)


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit numbers whose bits all depend on all."""
    x = x ^ (x >> _S33)
    x = x * _MIX1
    x ^= x >> _S33
    x = x * _MIX2
    x ^= x >> _S33
    return x


def _power(n: int) -> np.ndarray:
    global _powers
    if len(_powers) < n:
        steps = np.full(max(n, 2 * len(_powers)), _BASE, np.uint64)
        steps[0] = 1
        _powers = np.multiply.accumulate(steps)
    return _powers


def words(symbols: np.ndarray, is_word: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Hash, start and end of each run of word symbols."""
    edge = np.flatnonzero(np.diff(np.concatenate([[False], is_word, [False]]).view(np.int8)))
    starts, ends = edge[::2], edge[1::2]
    if not len(starts):
        return np.zeros(0, np.uint64), starts, ends
    lengths = ends - starts
    firsts = np.cumsum(lengths) - lengths
    inside = np.arange(int(lengths.sum())) - np.repeat(firsts, lengths)
    value = (symbols[is_word].astype(np.uint64) + np.uint64(1)) * _power(int(lengths.max()))[inside]
    return mix(np.add.reduceat(value, firsts) + lengths.astype(np.uint64) * _MIX1), starts, ends


def windows(hashes: np.ndarray, offsets: tuple[int, ...]) -> np.ndarray:
    """Hash of the words at ``offsets`` from each word on, for as many words as have them all."""
    n = len(hashes) - max(offsets)
    if n <= 0:
        return np.zeros(0, np.uint64)
    total = np.full(n, len(offsets), np.uint64) * _BASE
    for k, o in enumerate(offsets):
        total += hashes[o : o + n] * _odd(k)
    return mix(total)


def _odd(k: int) -> np.uint64:
    return mix(np.array([k + 1], np.uint64))[0] | np.uint64(1)


def groups(texts: list, most: int):
    """Index lists of texts whose lengths add up to about ``most``; a longer text is alone."""
    found, size = [], 0
    for i, t in enumerate(texts):
        if found and size + len(t) > most:
            yield found
            found, size = [], 0
        found.append(i)
        size += len(t) + 1
    if found:
        yield found
