"""Written tables of the training-data operators, and Arrow stages with bounded batches."""

from __future__ import annotations

import ctypes
from collections.abc import Callable, Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from vecfloat import scratch
from vecfloat.scratch import delete, discard, settled
from vecfloat.scratch import shared_path as new_path

__all__ = ["arrow_map", "delete", "discard", "documents", "fresh", "new_path", "placed", "settled", "stage"]

_MOST = 8 << 20


def stage(df: DataFrame, label: str, compression: str = "zstd") -> DataFrame:
    """Write ``df`` to the shared folder and read it again, with Arrow batches of few bytes on the way."""
    with scratch.arrow_batch_bytes(df.sparkSession, _MOST):
        return scratch.written(df, label, compression)


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def _give_back() -> None:
    """Free memory goes back to the system: idle Python workers stay and would hold it."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):  # another C library
        pass


def _in_parts(batches: Iterator[pa.RecordBatch], most: int = _MOST) -> Iterator[pa.RecordBatch]:
    """Batches cut into slices of about ``most`` bytes, at least one row each; nothing is copied."""
    for batch in batches:
        rows = batch.num_rows
        if batch.nbytes <= most or rows < 2:
            yield batch
            continue
        size = np.zeros(rows, np.int64)
        for column in batch.columns:
            if pa.types.is_string(column.type) or pa.types.is_binary(column.type):
                size += np.diff(np.frombuffer(column.buffers()[1], np.int32)[column.offset : column.offset + rows + 1])
        size += max(1, (batch.nbytes - int(size.sum())) // rows)
        start = held = 0
        for i, n in enumerate(size.tolist()):
            if held and held + n > most:
                yield batch.slice(start, i - start)
                start, held = i, 0
            held += n
        yield batch.slice(start, rows - start)


def arrow_map(df: DataFrame, run: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]], schema) -> DataFrame:
    """``df.mapInArrow`` in slices of bounded bytes, so that very long texts come few at a time.

    The plan runs when the caller says so, and then the session bounds what Spark sends at once: a bound that
    it was given stays as it is, and one without gets 8 MB in place of Spark's 64, which two tasks of an executor
    feel. Workers slice what comes either way.
    """
    scratch.bound_batches(df.sparkSession, _MOST)

    def bounded(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        try:
            yield from run(_in_parts(batches))
        finally:
            _give_back()

    return df.mapInArrow(bounded, schema)


def placed(rows: DataFrame, group: list[str], order: list[str], name: str, label: str) -> DataFrame:
    """``rows`` with ``name``, 1, 2, ... within its group (null a group of its own) by ``order``; ties in any order.

    Rows are dealt out by ranges of group and order together and written, so a hot group is spread over
    as many parts as its size asks for; places are counted within a part, and only the parts' counts are
    summed along a group.
    """
    part, within, before, count, *key = fresh(rows.columns, "_part", "_within", "_before", "_count", *(f"_group{i}" for i in range(len(group))))
    ranged = stage(rows.repartitionByRange(*group, *order).withColumn(part, F.spark_partition_id()), label)
    counts = ranged.groupBy(*group, part).agg(F.count(F.lit(1)).alias(count))
    along = Window.partitionBy(*group).orderBy(part)
    named = [F.col(g).alias(k) for g, k in zip(group, key, strict=True)]
    starts = counts.select(*named, F.col(part).alias(count + "p"), (F.sum(count).over(along) - F.col(count)).alias(before)).where(F.col(before) > 0)
    same = F.col(part) == F.col(count + "p")
    for g, k in zip(group, key, strict=True):
        same = same & F.col(g).eqNullSafe(F.col(k))
    numbered = ranged.withColumn(within, F.row_number().over(Window.partitionBy(part, *group).orderBy(*order)))
    out = numbered.hint("merge").join(starts, same, "left")
    place = F.coalesce(before, F.lit(0)).cast("long") + F.col(within)
    return out.withColumn(name, place).drop(part, within, before, count + "p", *key)


def fresh(columns: Iterable[str], *names: str) -> list[str]:
    """``names``, each lengthened until no column has it in any case."""
    taken, out = {c.lower() for c in columns}, []
    for name in names:
        while name.lower() in taken:
            name += "_"
        taken.add(name.lower())
        out.append(name)
    return out
