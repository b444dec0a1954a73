"""Fields of varying width in one little-endian bit stream."""

from __future__ import annotations

import numpy as np


def write_fields(values: np.ndarray, widths: np.ndarray) -> bytes:
    """Fields of 0 to 64 bits one after the other; each value fits its width."""
    v, w = np.asarray(values, np.uint64), np.asarray(widths, np.int64)
    some = w > 0
    v, w = v[some], w[some]
    if not len(w):
        return b""
    ends = np.cumsum(w)
    at = ends - w
    total = int(ends[-1])
    words = np.zeros(total // 64 + 2, np.uint64)
    k, off = at >> 6, (at & 63).astype(np.uint64)
    first = np.flatnonzero(np.concatenate(([True], k[1:] != k[:-1])))  # fields come in order, so those of a word are neighbours
    words[k[first]] = np.bitwise_or.reduceat(v << off, first)
    over = np.flatnonzero(off.astype(np.int64) + w > 64)  # one field at most crosses into a word
    words[k[over] + 1] |= v[over] >> (np.uint64(64) - off[over])
    return words.tobytes()[: -(-total // 8)]


class Reader:
    def __init__(self, raw: bytes):
        self.words = np.frombuffer(raw.ljust(-(-len(raw) // 8) * 8 + 8, b"\0"), np.uint64).tolist()
        self.at = 0

    def take(self, width: int) -> int:
        k, off = divmod(self.at, 64)
        self.at += width
        v = self.words[k] >> off
        if off + width > 64:
            v |= self.words[k + 1] << (64 - off)
        return v & ((1 << width) - 1)
