"""The front-bits codec: each value cut in two; a skewed dictionary for the left part, plain packing for the right."""

from __future__ import annotations

import numpy as np

from vecfloat.config import CodecConfig
from vecfloat.kernels import intcodecs
from vecfloat.kernels.ieee import bits_of

#: An exception of the left part: its 16 bits and its position in 16.
LEFT_EXC_BITS = 32


def cuts(width: int) -> range:
    """Where values of ``width`` bits may be cut: the left part has at most 16 bits."""
    return range(width - 16, width)


def cut_table(bits: np.ndarray, width: int, cfg: CodecConfig) -> list[tuple[int, int, int, int]]:
    """For each cut: (cut, dictionary bits, exceptions, total bits) on these values.

    The dictionary is the smallest of 1, 2, 4, 8 entries that leaves at most the allowed share of
    exceptions, or else the largest.
    """
    n, out = len(bits), []
    for p in cuts(width):
        count = np.sort(np.unique(bits >> np.array(p, bits.dtype), return_counts=True)[1])[::-1]
        for b in range(cfg.dict_bits_max + 1):
            exc = n - int(count[: 1 << b].sum())
            if 100 * exc <= cfg.dict_exc_percent * n:
                break
        out.append((p, b, exc, n * (p + b) + LEFT_EXC_BITS * exc))
    return out


def sample_params(bits: np.ndarray, width: int, cfg: CodecConfig) -> tuple[int, int, np.ndarray, int]:
    """cut, dictionary bits, dictionary and estimated bits for a sample.

    Rule ``cost``: fewest bits, ties to the smaller cut. Rule ``literal``: the smallest cut whose
    dictionary leaves at most the allowed share of exceptions, or else the largest cut.
    """
    table = cut_table(bits, width, cfg)
    if cfg.frb_rule == "cost":
        p, b, _, total = min(table, key=lambda t: (t[3], t[0]))
    else:
        p, b, _, total = next((t for t in table if 100 * t[2] <= cfg.dict_exc_percent * len(bits)), table[-1])
    return p, b, intcodecs.skewed_dictionary(bits >> np.array(p, bits.dtype), 1 << b), total


def encode(x: np.ndarray, p: int, b: int, words: np.ndarray) -> dict:
    """x [vectors, n] -> packed right parts, packed codes, exceptions."""
    bits = bits_of(x)
    left = bits >> np.array(p, bits.dtype)
    right = (bits & np.array((1 << p) - 1, bits.dtype)).astype(np.uint64)
    code, ok = np.zeros(x.shape, np.uint64), np.zeros(x.shape, bool)
    for i, w in enumerate(words):
        hit = left == w
        code[hit] = i
        ok |= hit
    bad = ~ok
    rows, at = np.nonzero(bad)
    ends = np.concatenate(([0], np.cumsum(bad.sum(axis=1))))
    pos, val = at.astype("<u2"), left[rows, at].astype("<u2")
    return {
        "payload": intcodecs.pack(right, p),
        "payload2": intcodecs.pack(code, b),
        "exc": bad.sum(axis=1),
        "exc_pos": [pos[a:c].tobytes() for a, c in zip(ends[:-1], ends[1:], strict=True)],
        "exc_val": [val[a:c].tobytes() for a, c in zip(ends[:-1], ends[1:], strict=True)],
    }


def decode(right: np.ndarray, codes: np.ndarray, n: int, p: int, b: int, words: np.ndarray, row: np.ndarray, pos: np.ndarray, val: np.ndarray, dtype) -> np.ndarray:
    """Packed vectors (uint8 [vectors, bytes]) of one length, cut and dictionary, and all exceptions (vector, place, left part) -> values [vectors, n]."""
    low = intcodecs.unpack_rows(right, n, p)
    table = np.zeros(max(1, 1 << b), np.uint64)
    table[: len(words)] = words
    left = table[intcodecs.unpack_rows(codes, n, b).view(np.int64)]
    left[row, pos] = val
    left <<= np.uint64(p)
    left |= low
    return left.view(np.float64) if dtype == np.float64 else left.astype(np.uint32).view(np.float32)
