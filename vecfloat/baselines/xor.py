"""Codecs that XOR each value with an earlier one, on values of 64 or 32 bits. State starts afresh in every chunk; the first value is stored as it is.

Each ``*_fields`` gives the fields of a chunk as (values, widths), each ``*_decode`` the chunk again. Encoding is
numpy throughout: where a codec keeps state, the places at which it changes are found first. Decoding walks
value by value, as every field's place depends on those before.
"""

from __future__ import annotations

import numpy as np

from vecfloat.baselines.bitstream import Reader
from vecfloat.kernels.decimal import POWERS
from vecfloat.kernels.ieee import bits_of, leading_zeros, trailing_zeros

#: Classes that numbers of leading zeros are rounded down to.
CLASSES = (0, 8, 12, 16, 18, 20, 22, 24)
#: How far back a reference may lie, and by width of the values: the low bits it must share and the
#: trailing zeros it must yield; the trailing zeros from which on the middle alone is stored; bits of a size.
BACK = 127
LOW_BITS, MIN_TRAILING = {64: 14, 32: 13}, {64: 13, 32: 12}
MANY_TRAILING, SIZE_BITS = {64: 6, 32: 5}, {64: 6, 32: 5}

_CLASS_OF = np.array([max(i for i, c in enumerate(CLASSES) if c <= z) for z in range(65)])
_CLASSES = np.array(CLASSES)

Fields = tuple[np.ndarray, np.ndarray]


def _wide(x: np.ndarray) -> tuple[np.ndarray, int]:
    """Bits as uint64, and the width of the values."""
    return bits_of(x).astype(np.uint64), x.dtype.itemsize * 8


def _array(bits: list[int], width: int) -> np.ndarray:
    return np.array(bits, np.uint64).view(np.float64) if width == 64 else np.array(bits, np.uint32).view(np.float32)


def _laid(*pairs: tuple) -> Fields:
    """Fields of every value, side by side (values, widths), as one sequence."""
    values = np.stack([np.asarray(v, np.uint64) for v, _ in pairs], axis=1).reshape(-1)
    widths = np.stack([np.asarray(w, np.int64) for _, w in pairs], axis=1).reshape(-1)
    return values, widths


def _with_previous(b: np.ndarray) -> np.ndarray:
    v = b.copy()
    v[1:] ^= b[:-1]
    return v


def _next_smaller(x: np.ndarray) -> np.ndarray:
    """For each place the next one with a smaller number, the length where there is none; few distinct numbers."""
    n = len(x)
    out = np.full(n, n)
    for t in np.unique(x):
        below = np.append(np.flatnonzero(x < t), n)
        at = np.flatnonzero(x == t)
        out[at] = below[np.searchsorted(below, at)]
    return out


def _window_starts(lead: np.ndarray, trail: np.ndarray) -> np.ndarray:
    """Which of the XORs that are not zero open a new window: the first, and then each that the last one's window does not hold."""
    opens = np.zeros(len(lead), bool)
    if len(lead):
        following = np.minimum(_next_smaller(lead), _next_smaller(trail)).tolist()
        i, at = 0, []
        while i < len(following):
            at.append(i)
            i = following[i]
        opens[at] = True
    return opens


def window_fields(b: np.ndarray, width: int) -> list[tuple]:
    """XOR with the previous value in a window of bits that stays until a value does not fit it: control and middle of each value."""
    n, size_bits = len(b), SIZE_BITS[width]
    v = _with_previous(b)
    lead, trail = np.minimum(leading_zeros(v, width), 31), trailing_zeros(v, width)
    control, control_bits, middle, middle_bits = (np.zeros(n, np.uint64), np.ones(n, np.int64), np.zeros(n, np.uint64), np.zeros(n, np.int64))
    changed = np.flatnonzero(v[1:]) + 1
    opens = _window_starts(lead[changed], trail[changed])
    window = changed[np.maximum.accumulate(np.where(opens, np.arange(len(changed)), 0))] if len(changed) else changed
    low, high = lead[window], trail[window]
    size = width - low - high
    control[changed] = np.where(opens, 3 | low << 2 | (size & (1 << size_bits) - 1) << 7, 1)
    control_bits[changed] = np.where(opens, 7 + size_bits, 2)
    middle[changed] = v[changed] >> high.astype(np.uint64)
    middle_bits[changed] = size
    if n:
        control_bits[0], middle[0], middle_bits[0] = 0, b[0], width
    return [(control, control_bits), (middle, middle_bits)]


def window_read(r: Reader, n: int, width: int, prefix=None) -> list[int]:
    out, low, high, size_bits = [], 0, 0, SIZE_BITS[width]
    for i in range(n):
        if prefix:
            prefix(i)
        if i == 0:
            out.append(r.take(width))
        elif not r.take(1):
            out.append(out[-1])
        else:
            if r.take(1):
                low, size = r.take(5), r.take(size_bits) or width
                high = width - low - size
            out.append(out[-1] ^ (r.take(width - low - high) << high))
    return out


def xprev_fields(x: np.ndarray) -> Fields:
    return _laid(*window_fields(*_wide(x)))


def xprev_decode(r: Reader, n: int, width: int = 64) -> np.ndarray:
    return _array(window_read(r, n, width), width)


def _classed(b: np.ndarray, v: np.ndarray, width: int, least_trailing: int, index: np.ndarray | None) -> Fields:
    """Modes of two bits: equal, middle alone, same class of leading zeros as the value before, new class.

    ``index`` goes with the first two modes, in seven bits. The class before counts only if the value before
    was of one of the last two modes.
    """
    n, size_bits = len(b), SIZE_BITS[width]
    back, back_bits = (index, 7) if index is not None else (np.zeros(n, np.int64), 0)
    trail = trailing_zeros(v, width)
    group = _CLASS_OF[leading_zeros(v, width)]
    lead = _CLASSES[group]
    equal = v == 0
    inner = ~equal & (trail > least_trailing)
    plain = ~equal & ~inner
    if n:
        equal[0] = inner[0] = plain[0] = False
    same = plain.copy()
    same[1:] &= plain[:-1] & (group[1:] == group[:-1])
    same[:1] = False
    size = np.where(inner, width - lead - trail, np.where(plain, width - lead, 0))
    modes = [equal, inner, same, plain & ~same]
    control = np.select(modes, [back << 2, 1 | back << 2 | group << 2 + back_bits | size << 5 + back_bits, np.full(n, 2), 3 | group << 2], 0)
    control_bits = np.select(modes, [2 + back_bits, 5 + back_bits + size_bits, 2, 5], 0)
    middle = np.where(inner, v >> trail.astype(np.uint64) % np.uint64(64), v)
    if n:
        middle[0], size[0] = b[0], width
    return _laid((control, control_bits), (middle, size))


def xflag_fields(x: np.ndarray) -> Fields:
    """XOR with the previous value, leading zeros in classes."""
    b, width = _wide(x)
    return _classed(b, _with_previous(b), width, MANY_TRAILING[width], None)


def references(bits: np.ndarray, width: int = 64) -> np.ndarray:
    """For each value the index of its reference: the latest one, at most ``BACK`` back, that shares its low bits
    and leaves nothing or many trailing zeros; otherwise the one before. -1 for the first."""
    bits = bits.astype(np.uint64, copy=False)
    n = len(bits)
    key = bits & np.uint64((1 << LOW_BITS[width]) - 1)
    order = np.argsort(key, kind="stable")
    latest = np.full(n, -1, np.int64)
    same = key[order[1:]] == key[order[:-1]]
    latest[order[1:][same]] = order[:-1][same]
    at = np.arange(n)
    found = (latest >= 0) & (at - latest <= BACK)
    v = bits ^ bits[np.maximum(latest, 0)]
    found &= (v == 0) | (trailing_zeros(v, width) > MIN_TRAILING[width])
    return np.where(found, latest, at - 1)


def _with_reference(b: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
    """XOR with the reference, and how far back it lies."""
    ref = references(b, width)
    return b ^ np.where(ref >= 0, b[np.maximum(ref, 0)], np.uint64(0)), np.arange(len(b)) - ref


def xwin_fields(x: np.ndarray) -> Fields:
    """Seven bits name the reference where it pays; otherwise the previous value serves."""
    b, width = _wide(x)
    v, back = _with_reference(b, width)
    return _classed(b, v, width, MIN_TRAILING[width], back)


def _classed_read(r: Reader, n: int, width: int, indexed: bool) -> np.ndarray:
    out, known, size_bits = [], 0, SIZE_BITS[width]
    for i in range(n):
        if i == 0:
            out.append(r.take(width))
            continue
        mode, v, back = r.take(2), 0, 1
        if mode < 2:
            if indexed:
                back = r.take(7)
            if mode:
                c, size = r.take(3), r.take(size_bits)
                v = r.take(size) << (width - CLASSES[c] - size)
        else:
            if mode == 3:
                known = r.take(3)
            v = r.take(width - CLASSES[known])
        out.append(out[i - back] ^ v)
    return _array(out, width)


def xflag_decode(r: Reader, n: int, width: int = 64) -> np.ndarray:
    return _classed_read(r, n, width, False)


def xwin_decode(r: Reader, n: int, width: int = 64) -> np.ndarray:
    return _classed_read(r, n, width, True)


def xbyte_fields(x: np.ndarray) -> Fields:
    """A header of 16 bits (7 reference, 3 byte count, 6 trailing zeros) and whole bytes; no state but the history.

    A count of 8 is written 0; 63 trailing zeros with count 0 mean an equal value.
    """
    b, width = _wide(x)
    v, back = _with_reference(b, width)
    trail = np.where(v == 0, 63, trailing_zeros(v, width))
    size = np.where(v == 0, 0, -(-(width - leading_zeros(v, width) - trail) // 8))
    header, header_bits, middle, middle_bits = back | (size & 7) << 7 | trail << 10, np.full(len(b), 16), v >> trail.astype(np.uint64), 8 * size
    if len(b):
        header[0], header_bits[0], middle[0], middle_bits[0] = 0, 0, b[0], width
    return _laid((header, header_bits), (middle, middle_bits))


def xbyte_decode(r: Reader, n: int, width: int = 64) -> np.ndarray:
    out = []
    for i in range(n):
        if i == 0:
            out.append(r.take(width))
            continue
        back, size, trail = r.take(7), r.take(3), r.take(6)
        v = 0 if size == 0 and trail == 63 else r.take(8 * (size or 8)) << trail
        out.append(out[i - back] ^ v)
    return _array(out, width)


def visible_decimals(x: np.ndarray, most: int = 15) -> np.ndarray:
    """Least q with x = integer / 10**q, -1 where there is none up to ``most``."""
    out = np.full(len(x), -1)
    with np.errstate(all="ignore"):
        for q in range(most, -1, -1):
            out[np.rint(x * POWERS[q]) / POWERS[q] == x] = q
    return out


def _restored(erased: np.ndarray, q: np.ndarray) -> np.ndarray:
    """The decimal of q places just above an erased value, away from zero."""
    p = POWERS[np.maximum(q, 0)]
    with np.errstate(all="ignore"):
        return np.copysign((np.floor(np.abs(erased) * p) + 1) / p, erased)


def erasure(x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Values with the bits zeroed that their visible decimals make redundant, and those decimals (-1: left as they are)."""
    b, q = bits_of(x), visible_decimals(x)
    digits = np.ceil(np.log10(np.maximum(np.abs(np.where(np.isfinite(x), x, 1)), 1e-300))) + q
    keep = np.ceil(q * np.log2(10)).astype(np.int64)  # bits after the binary point that the decimals need
    exponent = (b >> np.uint64(52) & np.uint64(2047)).astype(np.int64) - 1023
    drop = np.clip(52 - exponent - keep, 0, 52)
    erased = b >> drop.astype(np.uint64) << drop.astype(np.uint64)
    value = erased.view(np.float64)
    ok = (q >= 0) & (digits <= 15) & (drop > 0) & (erased != b) & (bits_of(_restored(value, q)) == b)
    return np.where(ok, value, x), np.where(ok, q, -1)


def xerase_fields(x: np.ndarray) -> Fields:
    """Before each value: 0, erased with as many decimals as before; 10, not erased; 11 and four bits, erased with so many."""
    value, q = erasure(x)
    erased = np.flatnonzero(q >= 0)
    again = np.zeros(len(q), bool)
    again[erased[1:]] = q[erased[1:]] == q[erased[:-1]]
    flag = np.select([q < 0, again], [np.full(len(q), 1), np.zeros(len(q), np.int64)], 3 | np.maximum(q, 0) << 2)
    flag_bits = np.select([q < 0, again], [2, 1], 6)
    return _laid((flag, flag_bits), *window_fields(*_wide(np.ascontiguousarray(value))))


def xerase_decode(r: Reader, n: int, width: int = 64) -> np.ndarray:
    q, last = [], [0]

    def prefix(_: int) -> None:
        if not r.take(1):
            q.append(last[0])
        elif not r.take(1):
            q.append(-1)
        else:
            last[0] = r.take(4)
            q.append(last[0])

    value = _array(window_read(r, n, width, prefix), width)
    places = np.array(q, np.int64)
    return np.where(places >= 0, _restored(value, places), value)
