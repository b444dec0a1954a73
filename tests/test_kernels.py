from __future__ import annotations

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from hypothesis.extra import numpy as hnp

from vecfloat.baselines import CODECS, COMPARED32
from vecfloat.baselines.bitstream import Reader, write_fields
from vecfloat.config import CodecConfig
from vecfloat.kernels import decimal, frontbits, intcodecs, rowgroup
from vecfloat.kernels.ieee import bit_length, bits_of, equidistant, leading_zeros, trailing_zeros

CFG = CodecConfig(rg_vectors=10)
DOUBLES = hnp.arrays(np.float64, st.integers(0, 1500), elements=st.floats(allow_nan=True, allow_infinity=True, width=64))
NAN = np.frombuffer(np.array([0x7FF8000000000001, 0xFFF0000000000123, 0x7FF0000000000001], np.uint64).tobytes())
SPECIALS = np.concatenate((NAN, [np.inf, -np.inf, 0.0, -0.0, 5e-324, -2.5e-310, 1.7976931348623157e308, 2.0**51, 2.0**53 - 1, 2.0**53 + 2, 1e22, 8.0605, 37.3, 100.8333]))


def cut(x, cfg=CFG):
    return [x[i : i + cfg.vector] for i in range(0, len(x), cfg.vector)]


def same_bits(a, b):
    return len(a) == len(b) and bool((bits_of(np.ascontiguousarray(a)) == bits_of(np.ascontiguousarray(b))).all())


@pytest.mark.parametrize("w", range(65))
def test_packing_is_identity_at_every_width(w):
    rng = np.random.default_rng(w)
    for n in (1, 31, 32, 64, 65, 1023, 1024):
        x = rng.integers(0, 1 << 63, (3, n), dtype=np.uint64) * np.uint64(2) + rng.integers(0, 2, (3, n), dtype=np.uint64)
        x = x >> np.uint64(64 - w) if w else np.zeros_like(x)
        raw = intcodecs.pack(x, w)
        assert all(len(r) == intcodecs.packed_size(n, w) for r in raw)
        assert (intcodecs.unpack(raw, n, w) == x).all()


def test_packed_values_lie_low_bit_first():
    assert intcodecs.pack(np.array([[1, 2, 3]], np.uint64), 3)[0] == bytes([0b11010001, 0b0])


def test_frame_of_reference_survives_the_whole_range():
    x = np.array([[-(2**63), 2**63 - 1, 0, -1], [5, 5, 5, 5]], np.int64)
    base, width, raw = intcodecs.ffor(x)
    assert width.tolist() == [64, 0] and raw[1] == b""
    for fused in (True, False):
        assert (intcodecs.unffor(raw[:1], 4, 64, base[:1], fused) == x[:1]).all()
        assert (intcodecs.unffor(raw[1:], 4, 0, base[1:], fused) == x[1:]).all()


@given(st.lists(st.integers(-(2**40), 2**40), min_size=0, max_size=300))
def test_delta_runs_and_dictionary(values):
    x = np.array(values, np.int64)
    first, w, raw = intcodecs.delta(x)
    assert (intcodecs.undelta(len(x), first, w, raw) == x).all()
    at, length = intcodecs.runs(x)
    assert (np.repeat(x[at], length) == x).all()
    items, codes = intcodecs.dictionary(x)
    assert (items[codes] == x).all() and [*dict.fromkeys(values)] == items.tolist()


def test_bit_counts():
    u = np.array([0, 1, 2, 3, 2**32, 2**63, 2**64 - 1], np.uint64)
    assert bit_length(u).tolist() == [0, 1, 2, 2, 33, 64, 64]
    assert leading_zeros(u).tolist() == [64, 63, 62, 62, 31, 0, 0]
    assert trailing_zeros(u).tolist() == [64, 0, 1, 0, 32, 63, 0]


def test_equidistant_positions():
    assert equidistant(8, 100).tolist() == [0, 12, 25, 37, 50, 62, 75, 87]
    assert equidistant(8, 3).tolist() == [0, 1, 2] and len(equidistant(8, 0)) == 0


def test_worked_example():
    x = np.array([8.0605])
    d, ok = decimal.to_integers(x, np.array(4), np.array(0))
    assert d[0] == 80605 and not ok[0]
    d, ok = decimal.to_integers(x, np.array(14), np.array(10))
    assert d[0] == 80605 and ok[0]
    d, _ = decimal.to_integers(np.array([37.3]), np.array(14), np.array(0))
    assert d[0] == 3730000000000000


def test_pairs():
    pairs = CFG.pairs
    assert len(pairs) == 253 and all(f <= e for e, f in pairs) and pairs == sorted(pairs, key=lambda p: (-p[0], -p[1]))


def test_exceptions_use_the_first_good_integer_as_filler():
    x = np.array([[1 / 3, 1.25, 2.5, np.nan]])
    got = decimal.encode(x, np.array([[14, 12]]), CFG)
    assert got["exc"].tolist() == [2] and np.frombuffer(got["exc_pos"][0], "<u2").tolist() == [0, 3]
    assert got["base"][0] == 125 and got["width"][0] == bit_length(np.uint64(125))
    bad = decimal.encode(np.full((1, 5), np.pi), np.array([[0, 0]]), CFG)
    assert bad["width"][0] == 0 and bad["base"][0] == 0 and bad["exc"][0] == 5


@pytest.mark.parametrize("scheme", ["ADAPT", "DEC", "FRB", "CASC"])
@pytest.mark.parametrize("size", [1, 2, 1023, 1024, 1025, 10_239, 10_240])
def test_lengths(scheme, size):
    x = np.round(np.random.default_rng(size).random(size) * 1000, 2)
    assert same_bits(rowgroup.decode(rowgroup.encode_group(cut(x), CFG, scheme))[0], x)


@pytest.mark.parametrize("scheme", ["ADAPT", "DEC", "FRB", "CASC"])
def test_special_values(scheme):
    for x in (SPECIALS, np.tile(SPECIALS, 200), np.full(4096, -0.0), np.full(3000, NAN[1])):
        assert same_bits(rowgroup.decode(rowgroup.encode_group(cut(x), CFG, scheme))[0], x)


@settings(max_examples=60, deadline=None)
@given(DOUBLES, st.sampled_from(["ADAPT", "DEC", "FRB", "CASC"]))
def test_any_doubles(x, scheme):
    if len(x):
        assert same_bits(rowgroup.decode(rowgroup.encode_group(cut(x), CFG, scheme))[0], x)


@settings(max_examples=30, deadline=None)
@given(hnp.arrays(np.float32, st.integers(1, 1300), elements=st.floats(width=32, allow_nan=True)), st.sampled_from(["ADAPT", "DEC", "FRB", "CASC"]))
def test_any_floats(x, scheme):
    got = rowgroup.decode(rowgroup.encode_group(cut(x), CFG, scheme))[0]
    assert got.dtype == np.float32 and (got.view(np.uint32) == x.view(np.uint32)).all()


@settings(max_examples=25, deadline=None)
@given(DOUBLES, st.sampled_from(sorted(CODECS)))
def test_baselines_are_lossless(x, name):
    if len(x):
        bits, raw = CODECS[name].encode(x, CFG)
        assert same_bits(CODECS[name].decode(raw, len(x), CFG, x.dtype), x)
        if name.startswith("X"):
            assert len(raw) == -(-bits // 8)


@pytest.mark.parametrize(("name", "limit"), [("XPREV", 1), ("XFLAG", 2), ("XWIN", 9), ("XBYTE", 16), ("ADAPT", 0), ("XERASE", 3)])
def test_limits_on_a_constant_column(name, limit):
    x = np.full(CFG.rg_values, 3.25)
    bits, _ = CODECS[name].encode(x, CFG)
    assert limit <= bits / len(x) < limit + 0.1


def test_baselines_on_special_values():
    for name, codec in CODECS.items():
        for x in (SPECIALS, np.tile(SPECIALS, 90)):
            assert same_bits(codec.decode(codec.encode(x, CFG)[1], len(x), CFG, x.dtype), x), name


def test_fields_of_all_widths():
    rng = np.random.default_rng(1)
    widths = rng.integers(0, 65, 500).tolist()
    values = [int(rng.integers(0, 1 << 62)) * 4 + 3 & (1 << w) - 1 for w in widths]
    reader = Reader(write_fields(values, widths))
    assert [reader.take(w) for w in widths] == values


def test_level1_and_level2_invariants():
    rng = np.random.default_rng(0)
    mixed = np.concatenate([np.round(rng.random(1024) * 100, int(q)) for q in rng.integers(0, 8, 30)])
    candidates, bits, size = decimal.level1(mixed, CFG)
    assert 1 <= len(candidates) <= 5 and size == 8 * 32 and bits > 0
    counts = [n for *_, n in candidates]
    assert counts == sorted(counts, reverse=True)
    x = mixed.reshape(-1, 1024)
    pairs, tried = decimal.level2(x, [c[:2] for c in candidates], CFG)
    assert tried.max() <= len(candidates)
    assert (decimal.level2(x, [candidates[0][:2]], CFG)[1] == 0).all()
    best = decimal.best_pairs(x, CFG)[1]
    sampled = np.array([decimal.pair_cost(*decimal.to_integers(v, p[0], p[1]), 80) for v, p in zip(x, pairs, strict=True)])
    assert (best <= sampled).all()


def test_stop_rule_of_level2():
    """Costs worse, worse: stop after two in a row that do not improve, though a later one would."""
    x = np.round(np.random.default_rng(5).random((1, 1024)) * 10, 2)
    order = [(13, 11), (5, 0), (4, 0), (14, 12)]
    pair, tried = decimal.level2(x, order, CFG)
    costs = [int(decimal._costs(x[:, equidistant(32, 1024)], np.array([p]), CFG)[0, 0]) for p in order]
    if costs[1] >= costs[0] and costs[2] >= costs[0]:
        assert tried[0] == 3 and tuple(pair[0]) == order[0]


def test_front_bits_dictionary():
    left = np.repeat(np.arange(12, dtype=np.uint64), [900, 40, 20, 15, 5, 5, 5, 5, 2, 1, 1, 1])
    bits = left << np.uint64(52) | np.arange(len(left), dtype=np.uint64)
    table = {p: (b, exc) for p, b, exc, _ in frontbits.cut_table(bits, 64, CFG)}
    assert table[52] == (0, 100)
    p, b, words, total = frontbits.sample_params(bits, 64, CFG)
    assert len(words) <= 8 and 48 <= p <= 63 and total == min(t[3] for t in frontbits.cut_table(bits, 64, CFG))
    literal = frontbits.sample_params(bits, 64, CodecConfig(frb_rule="literal"))
    assert literal[0] == next(q for q, _, exc, _ in frontbits.cut_table(bits, 64, CFG) if 10 * exc <= len(bits))


def test_cascade_prefers_what_is_smallest():
    rng = np.random.default_rng(2)
    few = rng.choice(rng.random(50), 10_240)
    assert rowgroup.encode_group(cut(few), CFG, "CASC").column("scheme")[0].as_py() in ("DICT", "DDICT")
    runs = np.repeat(rng.random(10), 1024)
    assert rowgroup.encode_group(cut(runs), CFG, "CASC").column("scheme")[0].as_py() == "RLE"
    options = rowgroup.cascade_options(cut(np.round(few, 3)), CFG)
    assert set(options) >= {"PLAIN", "DICT", "RLE"}


def test_differences_inside_cascades():
    """Ordered run values and dictionaries as differences, exceptions among them beside."""
    rising = np.repeat(np.round(np.arange(400) * 0.25, 2), 25)
    got = rowgroup.encode_group(cut(rising), CFG, "CASC")
    assert got.column("scheme")[0].as_py() == "DRLE" and same_bits(rowgroup.decode(got)[0], rising)
    falling = rising[::-1].copy()
    falling[:50] = 1 / 3 + 100  # not a decimal, still in order
    options = rowgroup.cascade_options(cut(falling), CFG)
    assert options["DRLE"].column("n_exc")[0].as_py() == 1
    for block in options.values():
        assert same_bits(rowgroup.decode(rowgroup.deserialize(rowgroup.serialize(block)))[0], falling)
    few = np.random.default_rng(3).choice(np.concatenate((np.round(np.arange(500) * 1.75, 2), [np.nan, -0.0, np.pi])), 10_240)
    assert same_bits(rowgroup.decode(rowgroup.encode_delta_dictionary(few, CFG))[0], few)


def test_blocks_of_many_row_groups_decode_in_order():
    """Widths, codecs and lengths that alternate row by row, sliced anywhere."""
    import pyarrow as pa

    rng = np.random.default_rng(7)
    parts = [np.round(rng.random(2100) * 10.0**k, k % 4) for k in range(6)] + [rng.random(1500), np.full(70, 1.5)]
    blocks = [rowgroup.encode_group(cut(p), CFG) for p in parts]
    whole = pa.concat_batches(blocks)
    assert same_bits(rowgroup.decode(whole)[0], np.concatenate(parts))
    mixed = whole.take(pa.array(rng.permutation(len(whole))))
    values, begin = rowgroup.decode(mixed)
    back = {tuple(rowgroup.decode(whole.slice(i, 1))[0].tolist()) for i in range(len(whole))}
    assert {tuple(values[a:b].tolist()) for a, b in zip(begin[:-1], begin[1:], strict=True)} == back
    assert same_bits(rowgroup.decode(whole.slice(3, 4))[0], np.concatenate([rowgroup.decode(whole.slice(i, 1))[0] for i in range(3, 7)]))


@settings(max_examples=25, deadline=None)
@given(hnp.arrays(np.float32, st.integers(0, 700), elements=st.floats(width=32, allow_nan=True)), st.sampled_from(COMPARED32))
def test_baselines_of_32_bits_are_lossless(x, name):
    bits, raw = CODECS[name].encode(x, CFG)
    assert (CODECS[name].decode(raw, len(x), CFG, x.dtype).view(np.uint32) == x.view(np.uint32)).all()
    if name.startswith("X"):
        assert len(raw) == -(-bits // 8)


def scalar_window_bits(x):
    """XOR with the previous value, value by value."""
    bits, low, high, last = 0, 65, 65, None
    for b in x.view(np.uint64).tolist():
        v = 0 if last is None else b ^ last
        lead, trail = min(64 - v.bit_length(), 31), (v & -v).bit_length() - 1
        if last is None:
            bits += 64
        elif not v:
            bits += 1
        elif lead >= low and trail >= high:
            bits += 2 + 64 - low - high
        else:
            low, high = lead, trail
            bits += 13 + 64 - low - high
        last = b
    return bits


@settings(max_examples=40, deadline=None)
@given(st.lists(st.sampled_from([0.5, 1.25, 3.75, 100.1, 1 / 3, -2.0, 0.0, 1e300]), max_size=200))
def test_window_changes_are_those_of_a_walk(values):
    x = np.array(values, np.float64)
    assert CODECS["XPREV"].encode(x, CFG)[0] == scalar_window_bits(x)


def test_single_precision_arithmetic():
    """Fewer values succeed than in doubles, and what is encoded comes back."""
    x = np.round(np.random.default_rng(1).random(5000) * 1000, 2).astype(np.float32)
    blocks = [rowgroup.encode_group(cut(x), CodecConfig(rg_vectors=10, arith32=a, max_e=10), "DEC") for a in ("double", "float")]
    assert all((rowgroup.decode(b)[0].view(np.uint32) == x.view(np.uint32)).all() for b in blocks)
    assert blocks[1].column("scheme")[0].as_py() == "DECF" and rowgroup.payload_bits(blocks[0]) < rowgroup.payload_bits(blocks[1])


def test_shuffling_within_a_vector_keeps_the_size_of_a_pair():
    x = np.round(np.random.default_rng(3).random(1024) * 500, 2)
    a = decimal.encode(x[None], np.array([[14, 12]]), CFG)
    b = decimal.encode(np.random.default_rng(4).permutation(x)[None], np.array([[14, 12]]), CFG)
    assert a["width"] == b["width"] and a["base"] == b["base"] and a["exc"] == b["exc"]
