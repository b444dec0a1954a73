"""The codecs that the adaptive one is compared with, on row-groups of an ordered column.

Every codec is lossless and keeps no state across row-groups. Values of 32 bits go through those of ``COMPARED32``. ``measure`` gives n, bits and the bytes
written of each row-group; ``roundtrip`` decodes them again and counts values that differ in a bit.
"""

from __future__ import annotations

import pickle
from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from vecfloat.baselines import decv, xor
from vecfloat.baselines.bitstream import Reader, write_fields
from vecfloat.config import CodecConfig
from vecfloat.kernels import intcodecs, rowgroup
from vecfloat.kernels.ieee import bits_of
from vecfloat.operators.layout import by_ordered_groups, by_physical_group, cut, numpy_of


@dataclass(frozen=True)
class Codec:
    """encode: values -> bits and bytes; decode: bytes, n and type -> values."""

    encode: Callable[[np.ndarray, CodecConfig], tuple[int, bytes]]
    decode: Callable[[bytes, int, CodecConfig, np.dtype], np.ndarray]


def _stream(fields, decode) -> Codec:
    def encode(x: np.ndarray, cfg: CodecConfig) -> tuple[int, bytes]:
        values, widths = fields(x)
        return int(widths.sum()), write_fields(values, widths)

    return Codec(encode, lambda raw, n, cfg, dtype: decode(Reader(raw), n, dtype.itemsize * 8))


def _block(level: int, size: int) -> Codec:
    """General-purpose blocks of ``size`` bytes."""

    def encode(x: np.ndarray, cfg: CodecConfig) -> tuple[int, bytes]:
        raw, c = x.tobytes(), zstandard.ZstdCompressor(level=level)
        parts = [c.compress(raw[i : i + size]) for i in range(0, len(raw), size)]
        return 8 * sum(map(len, parts)), pickle.dumps(parts)

    return Codec(encode, lambda raw, n, cfg, dtype: np.frombuffer(b"".join(zstandard.ZstdDecompressor().decompress(p) for p in pickle.loads(raw)), dtype))


def _decv_encode(x: np.ndarray, cfg: CodecConfig) -> tuple[int, bytes]:
    got = [decv.encode(x[i : i + cfg.vector]) for i in range(0, len(x), cfg.vector)]
    return sum(b for b, _ in got), pickle.dumps([p for _, p in got])


def _rows(scheme: str) -> Codec:
    def encode(x: np.ndarray, cfg: CodecConfig) -> tuple[int, bytes]:
        block = rowgroup.encode_group(cut(x, None, cfg)[0], cfg, scheme)
        return rowgroup.payload_bits(block), rowgroup.serialize(block)

    return Codec(encode, lambda raw, n, cfg, dtype: rowgroup.decode(rowgroup.deserialize(raw))[0].astype(dtype, copy=False))


def _rawfor_encode(x: np.ndarray, cfg: CodecConfig) -> tuple[int, bytes]:
    base, w, packed = intcodecs.ffor(bits_of(x).view(np.int64)[None])
    return len(x) * int(w[0]), pickle.dumps((int(base[0]), int(w[0]), packed[0]))


def _rawfor_decode(raw: bytes, n: int, cfg: CodecConfig, dtype: np.dtype) -> np.ndarray:
    base, w, packed = pickle.loads(raw)
    return intcodecs.unffor([packed], n, w, np.array([base]))[0].view(np.float64)


CODECS: dict[str, Codec] = {
    "XPREV": _stream(xor.xprev_fields, xor.xprev_decode),
    "XFLAG": _stream(xor.xflag_fields, xor.xflag_decode),
    "XWIN": _stream(xor.xwin_fields, xor.xwin_decode),
    "XBYTE": _stream(xor.xbyte_fields, xor.xbyte_decode),
    "DECV": Codec(_decv_encode, lambda raw, n, cfg, dtype: np.concatenate([np.zeros(0), *(decv.decode(p) for p in pickle.loads(raw))])),
    "XERASE": _stream(xor.xerase_fields, xor.xerase_decode),
    "ADAPT": _rows("ADAPT"),
    "CASC": _rows("CASC"),
    "BLOCKZ": _block(3, 1 << 20),
    "BLOCKZ256K": _block(3, 1 << 18),
    "RAW": Codec(lambda x, cfg: (8 * x.nbytes, x.tobytes()), lambda raw, n, cfg, dtype: np.frombuffer(raw, dtype)),
    "RAWFOR": Codec(_rawfor_encode, _rawfor_decode),
    "FRB": _rows("FRB"),
}

#: The six that are compared on 32-bit values, and plain values beside them.
COMPARED32 = ["XPREV", "XFLAG", "XWIN", "XBYTE", "FRB", "BLOCKZ", "RAW"]
#: The nine that are compared in size.
COMPARED = ["XPREV", "XFLAG", "XWIN", "XBYTE", "DECV", "XERASE", "ADAPT", "CASC", "BLOCKZ"]

def _grouped(df: DataFrame, xs: list[str], order_by: list[str] | None, cfg: CodecConfig, fn, schema: str, series: str | None) -> DataFrame:
    """``fn(rg, column, values)`` on every row-group of every column, nulls left out; one sort for all columns."""

    def values(array: pa.Array) -> np.ndarray:
        x, null = numpy_of(array)
        return x if null is None else x[~null]

    def run(rg: int, columns: dict[str, pa.Array]) -> pa.RecordBatch:
        return pa.Table.from_batches([fn(rg, x, values(array)) for x, array in columns.items()]).combine_chunks().to_batches()[0]

    if order_by:
        return by_ordered_groups(df, xs, order_by, cfg, run, schema, series)
    return by_physical_group(df, xs[0], cfg, lambda rg, array: fn(rg, xs[0], values(array)), schema)


def measure_columns(df: DataFrame, xs: list[str], codecs: list[str], order_by: list[str], cfg: CodecConfig = CodecConfig(), series: str | None = None) -> DataFrame:
    """rg, name, codec, n, bits, bytes for each row-group, column and codec; nulls are left out."""

    def fn(rg: int, x: str, values: np.ndarray) -> pa.RecordBatch:
        got = [CODECS[c].encode(values, cfg) for c in codecs]
        cols = [[rg] * len(codecs), [x] * len(codecs), codecs, [len(values)] * len(codecs), [b for b, _ in got], [len(r) for _, r in got]]
        return pa.RecordBatch.from_arrays([pa.array(c, pa.string() if i in (1, 2) else pa.int64()) for i, c in enumerate(cols)], ["rg", "name", "codec", "n", "bits", "bytes"])

    return _grouped(df, xs, order_by, cfg, fn, "rg long, name string, codec string, n long, bits long, bytes long", series)


def measure(df: DataFrame, x: str, codecs: list[str], order_by: list[str] | None = None, cfg: CodecConfig = CodecConfig(), series: str | None = None) -> DataFrame:
    """rg, codec, n, bits, bytes for each row-group and codec of one column, in its order or, without one, as rows come."""
    return measure_columns(df, [x], codecs, order_by, cfg, series).drop("name")


def roundtrip_columns(df: DataFrame, xs: list[str], codecs: list[str], order_by: list[str] | None, cfg: CodecConfig = CodecConfig(), series: str | None = None) -> DataFrame:
    """name, codec, n, mismatches (and the series): every row-group through every codec and back, compared bit for bit."""

    def fn(rg: int, x: str, values: np.ndarray) -> pa.RecordBatch:
        wrong = []
        for c in codecs:
            back = CODECS[c].decode(CODECS[c].encode(values, cfg)[1], len(values), cfg, values.dtype)
            wrong.append(int((bits_of(back) != bits_of(values)).sum()))
        return pa.RecordBatch.from_arrays([pa.array([x] * len(codecs)), pa.array(codecs), pa.array([len(values)] * len(codecs), pa.int64()), pa.array(wrong, pa.int64())], ["name", "codec", "n", "mismatches"])

    got = _grouped(df, xs, order_by, cfg, fn, "name string, codec string, n long, mismatches long", series)
    return got.groupBy(*(["series"] if series else []), "name", "codec").agg(F.sum("n").alias("n"), F.sum("mismatches").alias("mismatches"))


def roundtrip(df: DataFrame, x: str, codecs: list[str], order_by: list[str] | None = None, cfg: CodecConfig = CodecConfig()) -> DataFrame:
    """codec, n, mismatches of one column."""
    return roundtrip_columns(df, [x], codecs, order_by, cfg).drop("name")


def encoded(df: DataFrame, x: str, codec: str, order_by: list[str] | None = None, cfg: CodecConfig = CodecConfig(), series: str | None = None) -> DataFrame:
    """rg, codec, n, bits, width, payload: each row-group as the codec's own bytes; nulls are left out."""

    def fn(rg: int, x: str, values: np.ndarray) -> pa.RecordBatch:
        bits, raw = CODECS[codec].encode(values, cfg)
        cols = [pa.array([rg], pa.int64()), pa.array([codec]), pa.array([len(values)], pa.int64()), pa.array([bits], pa.int64()), pa.array([8 * values.itemsize], pa.int32()), pa.array([raw], pa.binary())]
        return pa.RecordBatch.from_arrays(cols, ["rg", "codec", "n", "bits", "width", "payload"])

    return _grouped(df, [x], order_by, cfg, fn, "rg long, codec string, n long, bits long, width int, payload binary", series)


def _blocks(batches, cfg: CodecConfig):
    for batch in batches:
        for rg, codec, n, width, raw in zip(*batch.columns, strict=True):
            codec = codec.as_py()
            yield rg.as_py(), codec, CODECS[codec].decode(raw.as_py(), n.as_py(), cfg, np.dtype(np.float64 if width.as_py() == 64 else np.float32))


def decoded(frame: DataFrame, cfg: CodecConfig = CodecConfig()) -> DataFrame:
    """rg, codec, pos, x of what ``encoded`` gave."""

    def run(batches):
        for rg, codec, x in _blocks(batches, cfg):
            n = len(x)
            yield pa.RecordBatch.from_arrays([pa.array(np.full(n, rg, np.int64)), pa.array([codec] * n, pa.string()), pa.array(np.arange(n, dtype=np.int64)), pa.array(x.astype(np.float64))], ["rg", "codec", "pos", "x"])

    return frame.select("rg", "codec", "n", "width", "payload").mapInArrow(run, "rg long, codec string, pos long, x double")


def aggregate(frame: DataFrame, cfg: CodecConfig = CodecConfig(), touch_only: bool = False) -> DataFrame:
    """n, total, low, high of what ``encoded`` gave; values never leave the worker, as in ``vecfloat.operators.table.aggregate``."""

    def run(batches):
        for _, _, x in _blocks(batches, cfg):
            if len(x):
                row = [len(x), 0.0 if touch_only else float(x.sum(dtype=np.float64)), float(x.min()), float(x.max())]
                yield pa.RecordBatch.from_arrays([pa.array([v]) for v in row], ["n", "total", "low", "high"])

    parts = frame.select("rg", "codec", "n", "width", "payload").mapInArrow(run, "n long, total double, low double, high double")
    return parts.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n"), F.sum("total").alias("total"), F.min("low").alias("low"), F.max("high").alias("high"))
