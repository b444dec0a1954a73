"""The compressed table: writing, reading back, scanning, summing, and looking into it."""

from __future__ import annotations

from collections.abc import Iterator
from decimal import Decimal, localcontext

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from vecfloat.config import CodecConfig
from vecfloat.kernels import intcodecs, rowgroup
from vecfloat.operators.layout import by_ordered_group, by_physical_group, by_sorted_group, cut, numpy_of
from vecfloat.scratch import file_system

_SPARK = {
    pa.int8(): "byte", pa.int32(): "int", pa.int64(): "long", pa.binary(): "binary", pa.string(): "string", pa.float64(): "double", pa.bool_(): "boolean", pa.list_(pa.int32()): "array<int>",
}
#: One row for each vector: its row-group, then what the codecs fill.
FRAME = "rg long, " + ", ".join(f"{name} {_SPARK[kind]}" for name, kind in rowgroup.FIELDS)

#: What decoding reads; zones and accounts stay in the file.
DECODED = [*rowgroup.DECODED, "n_null", "validity"]


def _packed(here: np.ndarray) -> bytes:
    return np.packbits(here, bitorder="little").tobytes()


def encode_block(rg: int, array: pa.Array, cfg: CodecConfig, scheme: str) -> pa.RecordBatch:
    """A row-group as rows of the frame. Nulls are left out of the vectors and kept as a bitmap of each row."""
    values, null = numpy_of(array)
    vectors, validity = cut(values, null, cfg)
    block = rowgroup.encode_group(vectors, cfg, scheme)
    if null is not None:
        if len(block) != len(vectors):  # a row-group that cascades is one row
            validity = [(int(null.sum()), _packed(~null))]
        for name, column in (("n_null", pa.array([v[0] for v in validity], pa.int32())), ("validity", pa.array([v[1] for v in validity], pa.binary()))):
            block = block.set_column(block.schema.get_field_index(name), name, column)
    return block.add_column(0, "rg", pa.array(np.full(len(block), rg)))


def compress(
    df: DataFrame, x: str, order_by: list[str] | None = None, series: str | None = None, cfg: CodecConfig = CodecConfig(), scheme: str = "ADAPT", exact_cuts: bool = False
) -> DataFrame:
    """Column ``x`` (double or float, nulls allowed) as a frame of compressed vectors.

    Without ``order_by`` rows are taken as each task reads them, in one stage without a shuffle. With it
    the sequence is that order (of each ``series``) after one range shuffle, and row-groups end with the
    sorted partition (and series) they lie in; with ``exact_cuts`` only the last one of a sequence is short, which
    takes a written copy and a second shuffle. ``scheme``: ADAPT, DEC, FRB or CASC.
    """

    def fn(rg: int, array: pa.Array) -> pa.RecordBatch:
        return encode_block(rg, array, cfg, scheme)

    if not order_by:
        return by_physical_group(df, x, cfg, fn, FRAME)
    return (by_ordered_group if exact_cuts else by_sorted_group)(df, x, order_by, cfg, fn, FRAME, series)


def with_nulls(block: pa.RecordBatch, values: np.ndarray) -> tuple[pa.Array, np.ndarray]:
    """Decoded ``values`` of all rows with their nulls put back, and how many values each row then has."""
    n, n_null = block.column("n").to_numpy().astype(np.int64), block.column("n_null").fill_null(0).to_numpy()
    size = n + n_null
    if not n_null.any():
        return pa.array(values), size
    ends = np.cumsum(size)
    here = np.ones(int(ends[-1]), bool)
    for i in np.flatnonzero(n_null):
        bits = np.frombuffer(block.column("validity")[i].as_py(), np.uint8)
        here[ends[i] - size[i] : ends[i]] = np.unpackbits(bits, count=int(size[i]), bitorder="little").astype(bool)
    out = np.zeros(len(here), values.dtype)
    out[here] = values
    return pa.array(out, mask=~here), size


def _parts(batches: Iterator[pa.RecordBatch], values: int = 1 << 19) -> Iterator[pa.RecordBatch]:
    """Rows of the frame that hold about so many values together, so that memory is bounded."""
    for batch in batches:
        if not batch.num_rows:
            continue
        n = batch.column("n").to_numpy().astype(np.int64)
        part = (np.cumsum(n) - n) // values
        edges = [0, *(np.flatnonzero(np.diff(part)) + 1).tolist(), batch.num_rows]
        for a, b in zip(edges[:-1], edges[1:], strict=True):
            yield batch.slice(a, b - a)


def decompress(frame: DataFrame, keep: tuple[str, ...] = ("rg", "vec"), float32: bool = False) -> DataFrame:
    """The values again: the kept columns, pos (from 0 within the vector, nulls counted) and x."""
    kinds = {f.name: f.dataType.simpleString() for f in frame.schema.fields}
    schema = "".join(f"{k} {kinds[k]}, " for k in keep) + "pos int, x " + ("float" if float32 else "double")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for block in _parts(batches):
            x, size = with_nulls(block, rowgroup.decode(block)[0])
            row = pa.array(np.repeat(np.arange(len(size)), size))
            pos = np.arange(len(x)) - np.repeat(np.cumsum(size) - size, size)
            yield pa.RecordBatch.from_arrays([*(block.column(k).take(row) for k in keep), pa.array(pos.astype(np.int32)), x.cast(pa.float32() if float32 else pa.float64())], [*keep, "pos", "x"])

    return frame.select(*dict.fromkeys([*keep, *DECODED])).mapInArrow(run, schema)


def may_match(lo: float | None, hi: float | None) -> Column:
    """Rows of the frame that can hold a value from ``lo`` to ``hi``; plain comparisons that Parquet statistics serve.

    NaN sorts above all numbers, so a range open above needs vectors that hold one.
    """
    out = F.lit(True)
    if lo is not None:
        out = out & (F.col("zmax") >= lo)
    if hi is not None:
        return out & (F.col("zmin") <= hi)
    return out | F.col("has_nan")


def _within(x: Column, lo: float | None, hi: float | None) -> Column:
    out = F.lit(True)
    if lo is not None:
        out = out & (x >= lo)
    return out & (x <= hi) if hi is not None else out


def scan(frame: DataFrame, lo: float | None = None, hi: float | None = None, skip: bool = True, keep: tuple[str, ...] = ("rg", "vec")) -> DataFrame:
    """Values between ``lo`` and ``hi`` inclusive: vectors that cannot match are skipped before decoding, and the range is applied again after it.

    Over a written table the zones are compared with Parquet's statistics first, so pages of other vectors are not read.
    """
    out = decompress(frame.where(may_match(lo, hi)) if skip else frame, keep)
    return out.where(_within(F.col("x"), lo, hi))


def _bytes() -> Column:
    return F.octet_length("payload") + F.coalesce(F.octet_length("payload2"), F.lit(0)) + F.octet_length("exc_val") + F.octet_length("exc_pos")


def scan_stats(frame: DataFrame, lo: float | None, hi: float | None) -> DataFrame:
    """vectors, vectors_read, bytes, bytes_read of a scan."""
    hit = may_match(lo, hi)
    return frame.agg(
        F.count(F.lit(1)).alias("vectors"), F.count_if(hit).alias("vectors_read"), F.sum(_bytes()).cast("long").alias("bytes"), F.coalesce(F.sum(F.when(hit, _bytes())), F.lit(0)).cast("long").alias("bytes_read")
    )


def scan_totals(frame: DataFrame, lo: float | None = None, hi: float | None = None, scale: int = 100) -> DataFrame:
    """rows, low, high, scaled of a scan, and vectors_read and bytes_read on the way: one pass over the vectors that can match.

    ``scaled`` is the exact sum of the values times ``scale``, each rounded; null where that is in no range of 38 digits.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for block in _parts(batches):
            size = sum(pc.sum(pc.binary_length(block.column(c))).as_py() or 0 for c in ("payload", "payload2", "exc_pos", "exc_val"))
            x = rowgroup.decode(block)[0].astype(np.float64, copy=False)
            hit = np.ones(len(x), bool)
            if lo is not None:
                hit &= ~(x < lo)
            if hi is not None:
                hit &= x <= hi
            x = x[hit]
            yield _row(_PARTIAL, [len(x), *_extremes(x), _scaled(x, scale), len(block), size])

    parts = frame.where(may_match(lo, hi)).select(*DECODED).mapInArrow(run, ", ".join(f"{n} {t}" for n, t in _PARTIAL))
    return parts.agg(
        _count("rows"), F.min("low").alias("low"), F.max("high").alias("high"), _exact_sum("scaled"), _count("vectors_read"), _count("bytes_read")
    )


_PARTIAL = [("rows", "long"), ("low", "double"), ("high", "double"), ("scaled", "string"), ("vectors_read", "long"), ("bytes_read", "long")]
_SUMS = [("n", "long"), ("total", "double"), ("low", "double"), ("high", "double"), ("scaled", "string")]
_ARROW = {"long": pa.int64(), "double": pa.float64(), "string": pa.string()}


def _row(fields: list[tuple[str, str]], values: list) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array([v], _ARROW[t]) for v, (_, t) in zip(values, fields, strict=True)], [n for n, _ in fields])


def _count(name: str) -> Column:
    return F.coalesce(F.sum(name), F.lit(0)).cast("long").alias(name)


def _exact_sum(name: str) -> Column:
    """Sum of whole numbers given as text, null if one is missing or the sum leaves 38 digits; 0 of none."""
    x = F.col(name).try_cast("decimal(38,0)")
    return F.when(F.count(F.lit(1)) == 0, F.lit(0).cast("decimal(38,0)")).when(F.count_if(x.isNull()) == 0, F.try_sum(x)).alias(name)


def _extremes(x: np.ndarray) -> tuple[float | None, float | None]:
    """Least and largest as Spark has them: NaN above all numbers."""
    if not len(x):
        return None, None
    low, high = float(x.min()), float(x.max())
    if low != low:
        real = x[~np.isnan(x)]
        low = float(real.min()) if len(real) else low
    return low, high


def whole_sum(d: np.ndarray) -> int:
    """The sum of int64 values in full, by their high and low halves."""
    return (int((d >> np.int64(32)).sum()) << 32) + int((d & np.int64(0xFFFFFFFF)).sum())


def _scaled(x: np.ndarray, scale: int) -> str | None:
    """The exact sum of values times ``scale``, each rounded, as text; None where a product is not finite."""
    with np.errstate(all="ignore"):
        y = np.rint(x * scale)
    if not len(y):
        return "0"
    if y.min() > -9e18 and y.max() < 9e18:
        return str(whole_sum(y.astype(np.int64)))
    return str(sum(map(int, y.tolist()))) if np.isfinite(y).all() else None


def aggregate(frame: DataFrame, fused: bool = True, touch_only: bool = False, scale: int = 100) -> DataFrame:
    """n, total, low, high and scaled (the exact sum of values times ``scale``, each rounded; null where one
    is not finite or the sum leaves 38 digits).

    Least and largest are Spark's own: NaN is above all numbers. Values never leave the worker: each task
    sends one row of partial results for some hundred vectors. ``touch_only`` decodes and reads every value,
    without sums. Where no exact sum is asked for (``scale`` 0, or ``touch_only``), values are folded while they
    are unpacked; ``fused`` False unpacks, scales and folds one after the other.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if fused and (touch_only or not scale):
                for n, total, x in rowgroup.folded(batch, not touch_only):
                    yield _row(_SUMS, [n, total, *_extremes(x), "0"])
                continue
            for _, x in rowgroup.pieces(batch, fused):
                x = x.reshape(-1).astype(np.float64, copy=False)
                if len(x):
                    yield _row(_SUMS, [len(x), 0.0 if touch_only else float(x.sum()), *_extremes(x), "0" if touch_only or not scale else _scaled(x, scale)])

    parts = frame.select(*rowgroup.DECODED).mapInArrow(run, ", ".join(f"{n} {t}" for n, t in _SUMS))
    return parts.agg(_count("n"), F.sum("total").alias("total"), F.min("low").alias("low"), F.max("high").alias("high"), _exact_sum("scaled"))


def decimal_of(x: float) -> Decimal:
    """A finite value by its shortest decimal, or, from 2**53 on, as the whole number that it is."""
    return Decimal(int(x)) if abs(x) >= 2.0**53 else Decimal(repr(x))


def sum_encoded(frame: DataFrame, scale: int = 2) -> DataFrame:
    """n, not_finite, total, digits: the exact sum of the finite values from the integers themselves.

    ``digits`` is the sum in full, as text; ``total`` the same as decimal(38, scale), null where it does not
    fit. Of decimal vectors only the integers are unpacked and summed, by pair; each pair's sum is scaled
    once. Exceptions and vectors of other codecs enter by ``decimal_of``. NaN and infinities are counted, not summed.
    """

    def partial(block: pa.RecordBatch) -> tuple[int, int, Decimal]:
        total, n, odd = Decimal(0), 0, 0
        columns = {c: block.column(c) for c in rowgroup.DECODED}
        size = columns["n"].to_numpy()
        dec = np.asarray(pc.equal(columns["scheme"], "DEC")) & (size > 0)
        columns |= {c: columns[c].fill_null(0).to_numpy() for c in ("e", "f", "bit_width", "base", "n_exc")}

        def add(values: np.ndarray) -> None:
            nonlocal total, odd
            finite = np.isfinite(values)
            odd += int((~finite).sum())
            total += sum((decimal_of(v) for v in values[finite].tolist()), Decimal(0))

        groups: dict[tuple, list[int]] = {}
        for i in np.flatnonzero(dec).tolist():
            groups.setdefault((int(size[i]), *(int(columns[c][i]) for c in ("bit_width", "e", "f"))), []).append(i)
        for (length, w, e, f), members in groups.items():
            at = np.array(members)
            raw = rowgroup._octets(columns["payload"], at, intcodecs.packed_size(length, w))
            d = intcodecs.unpack_rows(raw, length, w, columns["base"][at].view(np.uint64)).view(np.int64)
            row, place, value = rowgroup._exceptions(columns, at, np.dtype(np.float64 if columns["bits"][0].as_py() == 64 else np.float32))
            total += Decimal(whole_sum(d) - whole_sum(d[row, place])).scaleb(f - e)
            add(value.astype(np.float64))
            n += length * len(at)
        rest = np.flatnonzero(~dec)
        if len(rest):
            values = rowgroup.decode(block.take(pa.array(rest)))[0].astype(np.float64, copy=False)
            add(values)
            n += len(values)
        return n, odd, total

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        n = odd = 0
        total = Decimal(0)
        with localcontext() as context:
            context.prec = 1200  # sums of doubles stay exact
            for block in _parts(batches):
                got = partial(block)
                n, odd, total = n + got[0], odd + got[1], total + got[2]
        yield pa.RecordBatch.from_arrays([pa.array([n], pa.int64()), pa.array([odd], pa.int64()), pa.array([format(total, "f")])], ["n", "not_finite", "part"])

    def together(key: tuple, parts: pa.Table) -> pa.Table:
        with localcontext() as context:
            context.prec = 1200
            total = sum(map(Decimal, parts.column("part").to_pylist()), Decimal(0))
            digits = format(total.normalize() if total else Decimal(0), "f")
        return pa.table({"n": [sum(parts.column("n").to_pylist())], "not_finite": [sum(parts.column("not_finite").to_pylist())], "digits": [digits]})

    # one row for each task
    parts = frame.select(*rowgroup.DECODED).mapInArrow(run, "n long, not_finite long, part string").withColumn("one", F.lit(0))
    sums = parts.groupBy("one").applyInArrow(together, "n long, not_finite long, digits string")
    sums = sums.agg(_count("n"), _count("not_finite"), F.coalesce(F.max("digits"), F.lit("0")).alias("digits"))  # one row, of an empty frame too
    return sums.select("n", "not_finite", F.col("digits").try_cast(f"decimal(38,{scale})").alias("total"), "digits")


def value_at(frame: DataFrame, rg: int, vec: int, pos: int) -> DataFrame:
    """One value: equality filters prune to one row, and one vector is decoded."""
    return decompress(frame.where((F.col("rg") == rg) & (F.col("vec") == vec))).where(F.col("pos") == pos)


def mismatches(df: DataFrame, x: str, cfg: CodecConfig = CodecConfig(), scheme: str = "ADAPT", order_by: list[str] | None = None) -> DataFrame:
    """rg, vec, n, exceptions, mismatches: every vector encoded, decoded and compared bit for bit."""

    def fn(rg: int, array: pa.Array) -> pa.RecordBatch:
        vectors, _ = cut(*numpy_of(array), cfg)
        block = rowgroup.encode_group(vectors, cfg, scheme)
        decoded = rowgroup.decode(block)[0]
        given = np.concatenate(vectors) if vectors else decoded
        size = np.fromiter(map(len, vectors), np.int64, len(vectors))
        wrong = np.append(0, np.cumsum(decoded.view(f"u{decoded.dtype.itemsize}") != given.view(f"u{given.dtype.itemsize}")))
        ends = np.cumsum(size)
        exc = block.column("n_exc").to_numpy() if len(block) == len(vectors) else np.zeros(len(vectors))
        cols = [np.full(len(vectors), rg), np.arange(len(vectors), dtype=np.int32), size, exc.astype(np.int64), wrong[ends] - wrong[ends - size]]
        return pa.RecordBatch.from_arrays([pa.array(c) for c in cols], ["rg", "vec", "n", "exceptions", "mismatches"])

    schema = "rg long, vec int, n long, exceptions long, mismatches long"
    return by_ordered_group(df, x, order_by, cfg, fn, schema) if order_by else by_physical_group(df, x, cfg, fn, schema)


def write(frame: DataFrame, path: str, column_name: str, mode: str = "append") -> None:
    """Add a column to a compressed table; one partition for each column, so a reader lists only its own.

    Small pages, as a vector is one row: a filter on zones or on the vector then passes over the pages of others.
    """
    named = frame.withColumn("column_name", F.lit(column_name))
    named.write.mode(mode).option("compression", "none").option("parquet.page.row.count.limit", "64").partitionBy("column_name").parquet(path)


def read(spark: SparkSession, path: str, column_name: str) -> DataFrame:
    """The frame of a written column; no rows where none was written."""
    system, where = file_system(spark, path)
    schema = FRAME + ", column_name string"
    if not system.exists(where):
        return spark.createDataFrame([], schema)
    return spark.read.schema(schema).parquet(path).where(F.col("column_name") == column_name)
