"""Bits of IEEE numbers in numpy."""

from __future__ import annotations

import numpy as np


def bits_of(x: np.ndarray) -> np.ndarray:
    """The bit patterns of float64 or float32 values as unsigned integers of their size."""
    return np.ascontiguousarray(x).view(np.uint64 if x.dtype == np.float64 else np.uint32)


def bit_length(u: np.ndarray) -> np.ndarray:
    """Bits needed for unsigned 64-bit integers, 0 for 0."""
    u = np.asarray(u, np.uint64)
    out = np.zeros(u.shape, np.int64)
    for shift in (32, 16, 8, 4, 2, 1):
        big = u >= np.uint64(1) << np.uint64(shift)
        out += np.where(big, shift, 0)
        u = np.where(big, u >> np.uint64(shift), u)
    return out + (u > 0)


def leading_zeros(u: np.ndarray, width: int = 64) -> np.ndarray:
    return width - bit_length(u)


def trailing_zeros(u: np.ndarray, width: int = 64) -> np.ndarray:
    u = np.asarray(u, np.uint64)
    low = u & (~u + np.uint64(1))
    return np.where(u == 0, width, bit_length(low) - 1)


def equidistant(m: int, n: int) -> np.ndarray:
    """Positions of ``m`` picks of ``n`` items, evenly apart; all of them when there are no more than m."""
    return np.unique(np.arange(m, dtype=np.int64) * n // m) if n else np.zeros(0, np.int64)
