"""Bits of doubles and floats in DataFrames and SQL."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


def _retyped(x: pa.Array, kind: pa.DataType) -> pa.Array:
    """The same buffers under another type of the same width: nothing is copied."""
    if isinstance(x, pa.ChunkedArray):
        x = x.combine_chunks()
    return pa.Array.from_buffers(kind, len(x), x.buffers(), x.null_count, x.offset)


@F.arrow_udf(T.LongType())
def double_bits(x: pa.Array) -> pa.Array:
    return _retyped(x, pa.int64())


@F.arrow_udf(T.IntegerType())
def float_bits(x: pa.Array) -> pa.Array:
    return _retyped(x, pa.int32())


@F.arrow_udf(T.DoubleType())
def bits_double(b: pa.Array) -> pa.Array:
    return _retyped(b, pa.float64())


@F.arrow_udf(T.DoubleType())
def natural_log(x: pa.Array) -> pa.Array:
    with np.errstate(all="ignore"):
        return pa.array(np.log(x.to_numpy(zero_copy_only=False)))


def exponent(bits: Column) -> Column:
    return F.shiftrightunsigned(bits, 52).bitwiseAND(2047)


def leading_zeros(u: Column) -> Column:
    """Of a 64-bit pattern; a negative one has none."""
    return F.when(u < 0, F.lit(0)).when(u == 0, F.lit(64)).otherwise(64 - F.length(F.bin(u)))


def trailing_zeros(u: Column) -> Column:
    """Of a 64-bit pattern, without overflow: the bits below the lowest one set."""
    return F.when(u == 0, F.lit(64)).otherwise(F.bit_count(u.bitwiseXOR(_less_one(u))) - 1)


def _less_one(u: Column) -> Column:
    """u - 1 with wrap-around at the least long."""
    least = F.lit(-(2**63)).cast("bigint")
    return F.when(u == least, F.lit(2**63 - 1)).otherwise(u - F.lit(1))


def register(spark: SparkSession) -> None:
    """Make the functions callable from SQL: double_bits, float_bits, bits_double; dec_encode, dec_decode, dec_ok."""
    for f, name in ((double_bits, "double_bits"), (float_bits, "float_bits"), (bits_double, "bits_double")):
        spark.udf.register(name, f)
    powers = ", ".join(f"1e{i}D" for i in range(22))
    inverses = ", ".join(f"1e-{i}D" for i in range(22))
    spark.sql(
        f"""CREATE OR REPLACE TEMPORARY FUNCTION dec_encode(x DOUBLE, e INT, f INT) RETURNS BIGINT
        RETURN nullif(try_cast(x * element_at(array({powers}), e + 1) * element_at(array({inverses}), f + 1) + 6755399441055744D - 6755399441055744D AS BIGINT), {2**63 - 1})"""
    )
    spark.sql(
        f"""CREATE OR REPLACE TEMPORARY FUNCTION dec_decode(d BIGINT, e INT, f INT) RETURNS DOUBLE
        RETURN cast(d AS DOUBLE) * element_at(array({powers}), f + 1) * element_at(array({inverses}), e + 1)"""
    )
    spark.sql(
        """CREATE OR REPLACE TEMPORARY FUNCTION dec_ok(x DOUBLE, e INT, f INT) RETURNS BOOLEAN
        RETURN coalesce(dec_decode(dec_encode(x, e, f), e, f) = x, false)"""
    )
