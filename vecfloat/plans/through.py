"""Tables whose double columns go through a codec on their way into a query."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from vecfloat.config import CodecConfig
from vecfloat.kernels import rowgroup
from vecfloat.operators.layout import cut, numpy_of


def coded(array: pa.Array, cfg: CodecConfig, scheme: str = "ADAPT") -> pa.Array:
    """A column compressed and decoded again; nulls stay."""
    values, null = numpy_of(array)
    here = values if null is None else values[~null]
    if not len(here):
        return array
    back = rowgroup.decode(rowgroup.encode_group(cut(here, None, cfg)[0], cfg, scheme))[0]
    if null is None:
        return pa.array(back)
    out = values.copy()
    out[~null] = back
    return pa.array(out, mask=null)


def through_codec(df: DataFrame, cfg: CodecConfig = CodecConfig(), scheme: str = "ADAPT") -> DataFrame:
    """``df`` with every double and float column encoded and decoded, batch by batch, in the same stage as the scan.

    Lossless codecs leave all results as they are; other columns pass untouched.
    """
    places = [i for i, f in enumerate(df.schema.fields) if isinstance(f.dataType, (T.DoubleType, T.FloatType))]
    if not places:
        return df

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            cols = list(batch.columns)
            for i in places:
                cols[i] = coded(cols[i], cfg, scheme)
            yield pa.RecordBatch.from_arrays(cols, names=batch.schema.names)

    return df.mapInArrow(run, df.schema)
