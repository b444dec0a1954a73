"""Integer encodings on vectors: bit-packing, frame of reference, delta, runs, dictionaries.

A packed vector is one little-endian bit stream: value j has bits j*w to (j+1)*w. 64 values fill w
words of 64 bits, so packing works on 64 columns of all vectors of one width at once.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np

from vecfloat.kernels.ieee import bit_length


#: Values worked on at a time.
CHUNK = 200 * 1024


def packed_size(n: int, w: int) -> int:
    return -(-n * w // 8)


def pack_words(mat: np.ndarray, w: int) -> np.ndarray:
    """uint64 [vectors, n] -> uint64 words [vectors, ceil(n / 64) * w]."""
    nv, n = mat.shape
    groups = -(-n // 64)
    if w == 0 or not nv:
        return np.zeros((nv, 0), np.uint64)
    if n % 64:
        mat = np.concatenate((mat, np.zeros((nv, groups * 64 - n), np.uint64)), axis=1)
    cols = np.ascontiguousarray(mat.reshape(nv * groups, 64).T)
    words = np.zeros((w, nv * groups), np.uint64)
    for j in range(64):
        k, off = divmod(j * w, 64)
        words[k] |= cols[j] << np.uint64(off)
        if off + w > 64:
            words[k + 1] |= cols[j] >> np.uint64(64 - off)
    return np.ascontiguousarray(words.T).reshape(nv, groups * w)


def pack_rows(mat: np.ndarray, w: int) -> np.ndarray:
    """uint64 [vectors, n], each below 2**w -> uint8 [vectors, bytes of a vector]."""
    nv, n = mat.shape
    return pack_words(mat, w).view(np.uint8).reshape(nv, -1)[:, : packed_size(n, w)]


def pack(mat: np.ndarray, w: int) -> list[bytes]:
    """The same as the bytes of each vector."""
    return [row.tobytes() for row in pack_rows(mat, w)]


def as_words(raw: np.ndarray, n: int, w: int) -> np.ndarray:
    """The packed bytes [vectors, bytes] of vectors of n values -> words as [w, vectors * groups]."""
    groups = -(-n // 64)
    full = groups * w * 8
    if raw.shape[1] != full:
        raw = np.concatenate((raw, np.zeros((len(raw), full - raw.shape[1]), np.uint8)), axis=1)
    return np.ascontiguousarray(np.ascontiguousarray(raw).view(np.uint64).reshape(len(raw) * groups, w).T)


def columns_of(words: np.ndarray, w: int, add: np.ndarray | None = None) -> Iterator[np.ndarray]:
    """The values at place 0, 1, ... 63 of every group, one array after the other (the same memory each time), ``add`` added.

    A column of some hundred vectors stays in the nearest cache through all the steps on it.
    """
    v, t, mask = np.empty(words.shape[1], np.uint64), np.empty(words.shape[1], np.uint64), np.uint64((1 << w) - 1)
    for j in range(64):
        k, off = divmod(j * w, 64)
        np.right_shift(words[k], np.uint64(off), out=v)
        if off + w > 64:
            np.left_shift(words[k + 1], np.uint64(64 - off), out=t)
            np.bitwise_or(v, t, out=v)
        if off + w != 64:
            np.bitwise_and(v, mask, out=v)
        if add is not None:
            np.add(v, add, out=v)
        yield v


def unpack_rows(raw: np.ndarray, n: int, w: int, base: np.ndarray | None = None) -> np.ndarray:
    """uint8 [vectors, bytes] -> uint64 [vectors, n]; with ``base`` (uint64, one for each) added in the same pass."""
    nv, groups = len(raw), -(-n // 64)
    if not nv or not n:
        return np.zeros((nv, n), np.uint64)
    if w == 0:
        out = np.zeros((nv, n), np.uint64)
        return out if base is None else out + base[:, None]
    out = np.empty((nv, groups * 64), np.uint64)
    step = max(1, CHUNK // (groups * 64))
    for i in range(0, nv, step):
        part = raw[i : i + step]
        columns = np.empty((64, len(part) * groups), np.uint64)
        add = None if base is None else np.repeat(base[i : i + step], groups)
        for j, v in enumerate(columns_of(as_words(part, n, w), w, add)):
            columns[j] = v
        out[i : i + step].reshape(-1, 64)[:] = columns.T
    return out[:, :n]


def unpack(raw: list[bytes], n: int, w: int, base: np.ndarray | None = None) -> np.ndarray:
    """The same from the bytes of each vector."""
    return unpack_rows(np.frombuffer(b"".join(raw), np.uint8).reshape(len(raw), -1) if raw else np.zeros((0, 0), np.uint8), n, w, base)


def widths_of(mat: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """int64 [vectors, n] -> bases (minima) and the bits of max - min; n = 0 has base and width 0."""
    if not mat.shape[1]:
        return np.zeros(len(mat), np.int64), np.zeros(len(mat), np.int64)
    low, high = mat.min(axis=1), mat.max(axis=1)
    return low, bit_length(high.view(np.uint64) - low.view(np.uint64))


def ffor_rows(mat: np.ndarray) -> tuple[np.ndarray, np.ndarray, list[tuple[np.ndarray, np.ndarray]]]:
    """Frame of reference and packing of int64 [vectors, n]: bases, widths, and (vectors, their bytes) for each width."""
    base, width = widths_of(mat)
    shifted = mat.view(np.uint64) - base.view(np.uint64)[:, None]  # wraps, so any range is safe
    kinds = np.unique(width).tolist()
    if len(kinds) == 1:
        return base, width, [(np.arange(len(mat)), pack_rows(shifted, kinds[0]))]
    return base, width, [(at := np.flatnonzero(width == w), pack_rows(shifted[at], w)) for w in kinds]


def ffor(mat: np.ndarray) -> tuple[np.ndarray, np.ndarray, list[bytes]]:
    """The same with the bytes of each vector."""
    base, width, parts = ffor_rows(mat)
    out: list = [b""] * len(mat)
    for at, rows in parts:
        for i, row in zip(at.tolist(), rows, strict=True):
            out[i] = row.tobytes()
    return base, width, out


def unffor(raw: list[bytes], n: int, w: int, base: np.ndarray, fused: bool = True) -> np.ndarray:
    """Packed vectors of one width -> int64 [vectors, n]; unfused, the base is added in a second pass."""
    b = np.asarray(base, np.int64).view(np.uint64)
    if fused:
        return unpack(raw, n, w, b).view(np.int64)
    out = unpack(raw, n, w)
    return (out + b[:, None]).view(np.int64)


def zigzag(x: np.ndarray) -> np.ndarray:
    return ((x << np.int64(1)) ^ (x >> np.int64(63))).view(np.uint64)


def unzigzag(u: np.ndarray) -> np.ndarray:
    return (u >> np.uint64(1)).view(np.int64) ^ -(u & np.uint64(1)).view(np.int64)


def delta(x: np.ndarray) -> tuple[int, int, bytes]:
    """A sequence as its first value and packed zig-zag differences: first, width, bytes."""
    if not len(x):
        return 0, 0, b""
    z = zigzag(np.diff(x))
    w = int(bit_length(z.max())) if len(z) else 0
    return int(x[0]), w, pack(z[None, :], w)[0] if len(z) else b""


def undelta(n: int, first: int, w: int, raw: bytes) -> np.ndarray:
    if not n:
        return np.zeros(0, np.int64)
    steps = unzigzag(unpack([raw], n - 1, w)[0]) if n > 1 else np.zeros(0, np.int64)
    return np.cumsum(np.concatenate((np.array([first], np.int64), steps)))


def runs(x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """First position and length of each run of equal items."""
    if not len(x):
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    at = np.flatnonzero(np.concatenate(([True], x[1:] != x[:-1])))
    return at, np.diff(at, append=len(x))


def dictionary(x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct items in the order they first appear, and the code of each item."""
    items, first, inverse = np.unique(x, return_index=True, return_inverse=True)
    order = np.argsort(first, kind="stable")
    rank = np.empty(len(items), np.int64)
    rank[order] = np.arange(len(items))
    return items[order], rank[inverse.reshape(-1)]


def skewed_dictionary(x: np.ndarray, most: int) -> np.ndarray:
    """Up to ``most`` most frequent items; ties go to the smaller item."""
    items, count = np.unique(x, return_counts=True)
    return items[np.lexsort((items, -count))][:most]
