"""What the codecs decide on each row-group and vector, without writing anything."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from vecfloat.config import CodecConfig
from vecfloat.kernels import decimal, frontbits, intcodecs, rowgroup
from vecfloat.kernels.ieee import bit_length, bits_of, leading_zeros, trailing_zeros
from vecfloat.operators.layout import by_ordered_group, by_ordered_groups, by_physical_group, cut, numpy_of

_ARROW = {"long": pa.int64(), "string": pa.string(), "array<int>": pa.list_(pa.int32()), "array<bigint>": pa.list_(pa.int64())}


def per_group(df: DataFrame, x: str, order_by: list[str] | None, cfg: CodecConfig, fields: str, fn: Callable[[int, list[np.ndarray]], list[tuple]]) -> DataFrame:
    """``fn(rg, vectors)`` -> rows of ``fields`` ("name type, ...") for each row-group."""
    pairs = [f.split() for f in fields.split(", ")]

    def run(rg: int, array: pa.Array) -> pa.RecordBatch:
        values, null = numpy_of(array)
        rows = fn(rg, cut(values, null, cfg)[0])
        cols = list(zip(*rows, strict=True)) if rows else [[]] * len(pairs)
        return pa.RecordBatch.from_arrays([pa.array(list(c), _ARROW[t]) for c, (_, t) in zip(cols, pairs, strict=True)], [n for n, _ in pairs])

    return by_ordered_group(df, x, order_by, cfg, run, fields) if order_by else by_physical_group(df, x, cfg, run, fields)


def per_columns(df: DataFrame, xs: list[str], order_by: list[str], cfg: CodecConfig, fields: str, fn: Callable[[int, str, list[np.ndarray]], list[tuple]]) -> DataFrame:
    """``fn(rg, column, vectors)`` -> rows of ``fields`` for each row-group of each column, after one sort."""
    pairs = [f.split() for f in fields.split(", ")]

    def run(rg: int, columns: dict[str, pa.Array]) -> pa.RecordBatch:
        rows = [row for x, array in columns.items() for row in fn(rg, x, cut(*numpy_of(array), cfg)[0])]
        cols = list(zip(*rows, strict=True)) if rows else [[]] * len(pairs)
        return pa.RecordBatch.from_arrays([pa.array(list(c), _ARROW[t]) for c, (_, t) in zip(cols, pairs, strict=True)], [n for n, _ in pairs])

    return by_ordered_groups(df, xs, order_by, cfg, run, fields)


def _vec(rg: int, i: int, cfg: CodecConfig) -> int:
    return rg * cfg.rg_vectors + i


def _brute(rg: int, vectors: list[np.ndarray], cfg: CodecConfig) -> list[tuple]:
    out = []
    for i, v in enumerate(vectors):
        pair, cost = decimal.best_pairs(v[None], cfg)
        d, ok = decimal.integers(v, pair[0, 0], pair[0, 1], cfg)
        good = d[ok]
        width = int(intcodecs.widths_of(good[None])[1][0]) if len(good) else 0
        out.append((_vec(rg, i, cfg), int(pair[0, 0]), int(pair[0, 1]), width, int((~ok).sum()), int(cost[0])))
    return out


_PAIRED = "vec long, e long, f long, width long, exc long, bits long"


def brute_force(df: DataFrame, x: str, order_by: list[str] | None, cfg: CodecConfig) -> DataFrame:
    """vec, e, f, width, exc, bits: the best of all pairs on whole vectors."""
    return per_group(df, x, order_by, cfg, _PAIRED, lambda rg, vectors: _brute(rg, vectors, cfg))


def brute_force_by_column(df: DataFrame, xs: list[str], order_by: list[str], cfg: CodecConfig) -> DataFrame:
    """The same, with the name, for several columns."""
    return per_columns(df, xs, order_by, cfg, "name string, " + _PAIRED, lambda rg, x, vectors: [(x, *row) for row in _brute(rg, vectors, cfg)])


def level1(df: DataFrame, x: str, order_by: list[str] | None, cfg: CodecConfig) -> DataFrame:
    """rg, rank, e, f, n: the candidates of each row-group."""

    def fn(rg: int, vectors: list[np.ndarray]) -> list[tuple]:
        return [(rg, i + 1, e, f, n) for i, (e, f, n) in enumerate(rowgroup.level1(vectors, cfg)[0])]

    return per_group(df, x, order_by, cfg, "rg long, rank long, e long, f long, n long", fn)


def _level2(rg: int, vectors: list[np.ndarray], cfg: CodecConfig) -> list[tuple]:
    block = rowgroup.encode_adaptive(vectors, cfg, "DEC")
    vec = block.column("vec").to_numpy().astype(np.int64) + _vec(rg, 0, cfg)
    return list(zip(vec.tolist(), *(block.column(c).to_pylist() for c in ("e", "f", "tried", "bit_width", "n_exc", "payload_bits")), strict=True))


_TRIED = "vec long, e long, f long, tried long, width long, exc long, bits long"


def level2(df: DataFrame, x: str, order_by: list[str] | None, cfg: CodecConfig) -> DataFrame:
    """vec, e, f, tried, width, exc, bits of the decimal codec after both levels of sampling."""
    return per_group(df, x, order_by, cfg, _TRIED, lambda rg, vectors: _level2(rg, vectors, cfg))


def level2_by_column(df: DataFrame, xs: list[str], order_by: list[str], cfg: CodecConfig) -> DataFrame:
    """The same, with the name, for several columns."""
    return per_columns(df, xs, order_by, cfg, "name string, " + _TRIED, lambda rg, x, vectors: [(x, *row) for row in _level2(rg, vectors, cfg)])


def choices(df: DataFrame, x: str, order_by: list[str] | None, cfg: CodecConfig) -> DataFrame:
    """rg, sample_bits, sample_size, scheme."""

    def fn(rg: int, vectors: list[np.ndarray]) -> list[tuple]:
        c = rowgroup.choose(vectors, cfg)
        return [(rg, c["sample_bits"], c["sample_size"], c["scheme"])]

    return per_group(df, x, order_by, cfg, "rg long, sample_bits long, sample_size long, scheme string", fn)


def choices_by_column(df: DataFrame, xs: list[str], order_by: list[str], cfg: CodecConfig) -> DataFrame:
    """name, rg, sample_bits, sample_size, scheme of several columns."""

    def fn(rg: int, x: str, vectors: list[np.ndarray]) -> list[tuple]:
        c = rowgroup.choose(vectors, cfg)
        return [(x, rg, c["sample_bits"], c["sample_size"], c["scheme"])]

    return per_columns(df, xs, order_by, cfg, "name string, rg long, sample_bits long, sample_size long, scheme string", fn)


def front_bits(df: DataFrame, x: str, order_by: list[str] | None, cfg: CodecConfig, width: int = 64) -> DataFrame:
    """rg, cut, dict_bits, n, exc, bits: parameters from the sample, counts over the row-group."""

    def fn(rg: int, vectors: list[np.ndarray]) -> list[tuple]:
        sample = rowgroup.sample_of(vectors, cfg).astype(vectors[0].dtype)
        p, b, words, _ = frontbits.sample_params(bits_of(sample), width, cfg)
        bits = bits_of(np.concatenate(vectors))
        exc = int((~np.isin(bits >> np.array(p, bits.dtype), words)).sum())
        return [(rg, p, b, len(bits), exc, len(bits) * (p + b) + frontbits.LEFT_EXC_BITS * exc)]

    return per_group(df, x, order_by, cfg, "rg long, cut long, dict_bits long, n long, exc long, bits long", fn)


def cascades(df: DataFrame, x: str, order_by: list[str] | None, cfg: CodecConfig) -> DataFrame:
    """rg, form, n, bits of every form of each row-group, and which is chosen (1 or 0)."""

    def fn(rg: int, vectors: list[np.ndarray]) -> list[tuple]:
        options = rowgroup.cascade_options(vectors, cfg)
        bits = {k: rowgroup.payload_bits(block) for k, block in options.items()}
        best = min(bits, key=bits.__getitem__)
        n = sum(map(len, vectors))
        return [(rg, k, n, b, int(k == best)) for k, b in bits.items()]

    return per_group(df, x, order_by, cfg, "rg long, form string, n long, bits long, chosen long", fn)


def integer_widths(df: DataFrame, x: str, order_by: list[str] | None, cfg: CodecConfig, e: int = 14, f: int = 12) -> DataFrame:
    """vec, for_width, delta_width, runs, dict_size, dict_width of the integers of one pair (exceptions as the filler)."""

    def fn(rg: int, vectors: list[np.ndarray]) -> list[tuple]:
        out = []
        for i, v in enumerate(vectors):
            d, ok = decimal.to_integers(v, np.array(e), np.array(f), cfg.rounding)
            d = np.where(ok, d, d[ok.argmax()] if ok.any() else 0)
            z = intcodecs.delta(d)[1]
            items, _ = intcodecs.dictionary(d)
            out.append((_vec(rg, i, cfg), int(intcodecs.widths_of(d[None])[1][0]), z, len(intcodecs.runs(d)[0]), len(items), int(bit_length(np.uint64(len(items) - 1)))))
        return out

    return per_group(df, x, order_by, cfg, "vec long, for_width long, delta_width long, runs long, dict_size long, dict_width long", fn)


def scheme_bits(df: DataFrame, x: str, order_by: list[str] | None, cfg: CodecConfig, scheme: str) -> DataFrame:
    """rg, n, bits, total_bits of each row-group by one scheme."""

    def fn(rg: int, vectors: list[np.ndarray]) -> list[tuple]:
        block = rowgroup.encode_group(vectors, cfg, scheme)
        return [(rg, *(rowgroup.payload_bits(block, c) for c in ("n", "payload_bits", "total_bits")))]

    return per_group(df, x, order_by, cfg, "rg long, n long, bits long, total_bits long", fn)


def bits_by_column(df: DataFrame, xs: list[str], order_by: list[str], cfg: CodecConfig, scheme: str) -> DataFrame:
    """name, rg, n, bits of several columns by one scheme."""

    def fn(rg: int, x: str, vectors: list[np.ndarray]) -> list[tuple]:
        block = rowgroup.encode_group(vectors, cfg, scheme)
        return [(x, rg, *(rowgroup.payload_bits(block, c) for c in ("n", "payload_bits")))]

    return per_columns(df, xs, order_by, cfg, "name string, rg long, n long, bits long", fn)


PROFILE = [
    "n", "decimals_n", "decimals_least", "decimals_most", "decimals_sum", "decimals_sq", "non_unique", "value_sum", "value_sq", "exponent_sum", "exponent_sq", "ok_visible", "pairs", "lead_zeros", "trail_zeros",
]


def profiles(df: DataFrame, xs: list[str], order_by: list[str], cfg: CodecConfig, scale: int = 100) -> DataFrame:
    """name, vec, the statistics of ``PROFILE`` and ok_by_exponent (22 counts) of every vector: whole numbers, all in one pass.

    Sums and squares are of visible decimals, of values times ``scale`` (rounded) and of binary exponents;
    lead_zeros and trail_zeros count the zero bits of each value XOR the one before in its vector.
    """

    def fn(rg: int, x: str, vectors: list[np.ndarray]) -> list[tuple]:
        out = []
        for i, v in enumerate(vectors):
            q, bits = visible_places(v), bits_of(v).astype(np.uint64)
            seen = q[q >= 0]
            with np.errstate(all="ignore"):
                y = np.rint(v * scale).astype(np.int64)
            e = (bits >> np.uint64(52) & np.uint64(2047)).astype(np.int64)
            ok = np.stack([decimal.to_integers(v, np.array(k), np.array(0), cfg.rounding)[1] for k in range(22)])
            u = bits[1:] ^ bits[:-1]
            row = [
                len(v), len(seen), int(seen.min()) if len(seen) else None, int(seen.max()) if len(seen) else None, int(seen.sum()), int((seen * seen).sum()), len(v) - len(np.unique(v)),
                int(y.sum()), int((y * y).sum()), int(e.sum()), int((e * e).sum()), int(ok[np.maximum(q, 0), np.arange(len(v))][q >= 0].sum()), len(u), int(leading_zeros(u).sum()), int(trailing_zeros(u).sum()),
            ]
            out.append((x, _vec(rg, i, cfg), *row, ok.sum(axis=1).tolist()))
        return out

    return per_columns(df, xs, order_by, cfg, "name string, vec long, " + ", ".join(f"{f} long" for f in PROFILE) + ", ok_by_exponent array<bigint>", fn)


def visible_places(x: np.ndarray, most: int = 21) -> np.ndarray:
    """The least q for which x is the nearest double to some integer over 10**q, -1 where there is none."""
    out = np.full(len(x), -1)
    with np.errstate(all="ignore"):
        for q in range(most, -1, -1):
            out[np.rint(x * decimal.POWERS[q]) / decimal.POWERS[q] == x] = q
    return out
