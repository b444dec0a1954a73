"""Encoding and decoding vectors as functions: a grouped aggregate, a table function, scalar functions."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from vecfloat.config import CodecConfig
from vecfloat.kernels import decimal, rowgroup
from vecfloat.operators.table import with_nulls


def encode_values(values: np.ndarray) -> bytes:
    """Values as the serialized vectors of the adaptive codec."""
    x = np.ascontiguousarray(values, np.float64)
    cfg = CodecConfig()
    vectors = [x[i : i + cfg.vector] for i in range(0, len(x), cfg.vector)]
    return rowgroup.serialize(rowgroup.encode_group(vectors, cfg))


def decode_values(payload: bytes) -> np.ndarray:
    """The values again, nulls left out."""
    return rowgroup.decode(rowgroup.deserialize(payload))[0]


def decode_array(payload: bytes) -> pa.Array:
    """The values again, nulls in their places."""
    block = rowgroup.deserialize(payload)
    return with_nulls(block, rowgroup.decode(block)[0])[0]


@F.pandas_udf(T.BinaryType())
def encode_vector(values: pd.Series) -> bytes:
    """Grouped aggregate: one compressed value for a group that fits a task, its values in the order they arrive."""
    return encode_values(values.to_numpy(np.float64))


@F.arrow_udf(T.LongType())
def encode_decimal(x: pa.Array) -> pa.Array:
    """Integers of the pair (14, 12); null where the value is an exception."""
    values = x.to_numpy(zero_copy_only=False)
    d, ok = decimal.to_integers(values, np.array(14), np.array(12))
    return pa.array(d, mask=~ok)


class DecodeVector:
    """Table function: payload -> pos, value."""

    def eval(self, payload: bytes) -> Iterator[tuple[int, float]]:
        if payload is not None:
            yield from enumerate(decode_array(payload).to_pylist())


decode_vector = F.udtf(DecodeVector, returnType="pos int, value double")


def register(spark: SparkSession) -> None:
    spark.udf.register("encode_vector", encode_vector)
    spark.udf.register("encode_decimal", encode_decimal)
    spark.udtf.register("decode_vector", decode_vector)
