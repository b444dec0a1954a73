"""Words cut at ASCII white space and their hashes, in numpy."""

from __future__ import annotations

import numpy as np

M1, M2, M3 = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)
#: The characters that part words: space, tab, line feed, vertical tab, form feed, carriage return.
WHITE = " \t\n\x0b\x0c\r"


def mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * M2
    x = (x ^ (x >> np.uint64(27))) * M3
    return x ^ (x >> np.uint64(31))


def word_hashes(data: bytes) -> np.ndarray:
    """A 64-bit hash of each word of UTF-8 ``data``: its bytes, each mixed with its place, and its length."""
    buf = np.frombuffer(data, np.uint8)
    inside = (buf != 32) & ((buf < 9) | (buf > 13))
    edges = np.flatnonzero(np.diff(inside.view(np.int8), prepend=0, append=0))
    starts, ends = edges[::2], edges[1::2]
    if not len(starts):
        return np.zeros(0, np.uint64)
    place = np.arange(len(buf), dtype=np.uint64)
    place[starts[0] :] -= np.repeat(starts, np.diff(starts, append=len(buf))).astype(np.uint64)
    terms = mixed((place << np.uint64(8) | buf) * M1 + M3)
    terms[~inside] = 0
    return mixed(np.add.reduceat(terms, starts) + (ends - starts).astype(np.uint64))


def window_hashes(h: np.ndarray, k: int) -> np.ndarray:
    """A hash of each k words in a row; fewer than k words are one window."""
    n = len(h)
    if not n:
        return h
    k = min(k, n)
    x = np.full(n - k + 1, k, np.uint64)
    for i in range(k):
        x = mixed((x + h[i : n - k + 1 + i]) * M1)
    return x
