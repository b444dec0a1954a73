"""Per-value decimals: each value has its own exponent, the least whose 32-bit digits give it back."""

from __future__ import annotations

import numpy as np

from vecfloat.kernels import intcodecs
from vecfloat.kernels.ieee import bit_length, bits_of

#: Exponents tried, and what an exception takes.
MOST, EXC_BITS = 22, 80
_POWERS, _INVERSES = np.array([float(f"1e{i}") for i in range(MOST + 1)]), np.array([float(f"1e-{i}") for i in range(MOST + 1)])


def digits(x: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Digits, exponents and where there are any."""
    d, e, ok = np.zeros(len(x), np.int64), np.zeros(len(x), np.int64), np.zeros(len(x), bool)
    with np.errstate(all="ignore"):
        for q in range(MOST + 1):
            y = np.rint(x * _POWERS[q])
            fits = ~ok & (np.abs(y) < 2**31)
            back = np.where(fits, y, 0).astype(np.int64) * _INVERSES[q]
            hit = fits & (bits_of(back) == bits_of(x))
            d[hit], e[hit] = y[hit].astype(np.int64), q
            ok |= hit
    return d, e, ok


def encode(x: np.ndarray) -> tuple[int, tuple]:
    """Bits of a vector and its parts: digits by frame of reference, exponents packed, exceptions raw."""
    d, e, ok = digits(x)
    filler = d[ok.argmax()] if ok.any() else 0
    d = np.where(ok, d, filler)
    base, w, packed = intcodecs.ffor(d[None])
    we = int(bit_length(np.uint64(e.max()))) if len(e) else 0
    at = np.flatnonzero(~ok)
    bits = len(x) * (int(w[0]) + we) + EXC_BITS * len(at)
    return bits, (len(x), int(base[0]), int(w[0]), packed[0], we, intcodecs.pack(e[None].astype(np.uint64), we)[0], at.astype("<u2").tobytes(), x[at].tobytes())


def decode(parts: tuple) -> np.ndarray:
    n, base, w, packed, we, exponents, pos, val = parts
    if not n:
        return np.zeros(0)
    d = intcodecs.unffor([packed], n, w, np.array([base]))[0]
    e = intcodecs.unpack([exponents], n, we)[0].view(np.int64)
    out = d * _INVERSES[e]
    out[np.frombuffer(pos, "<u2").astype(np.int64)] = np.frombuffer(val)
    return out
