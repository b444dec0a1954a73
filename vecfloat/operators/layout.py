"""Sequences cut into vectors and row-groups."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from itertools import chain, groupby

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from vecfloat.columns import Column
from vecfloat.config import CodecConfig
from vecfloat.scratch import written

_LOCAL = 33


def global_index(df: DataFrame, order_by: list[str], series: str | None = None) -> DataFrame:
    """``df`` with ``idx``, 0, 1, ... in the given order (within each series).

    Rows are range-partitioned and sorted once and written, as range boundaries come from a sample and
    would differ on a second run; the partitions' row counts, one row each, become offsets. Nothing is
    sorted or counted in one task: a series that holds most rows is counted partition by partition. Ties
    beyond ``order_by`` are in no fixed order.
    """
    keys = ([series] if series else []) + list(order_by)
    ranged = df.repartitionByRange(*keys).sortWithinPartitions(*keys)
    rows = written(ranged.withColumn("_at", F.monotonically_increasing_id()), "ordered")
    rows = rows.withColumn("_part", F.shiftright("_at", _LOCAL)).withColumn("_local", F.col("_at").bitwiseAND((1 << _LOCAL) - 1))
    counts = rows.groupBy("_part", *([series] if series else [])).agg(F.count(F.lit(1)).alias("_n"), F.min("_local").alias("_least"))
    along = Window.partitionBy(series).orderBy("_part") if series else Window.orderBy("_part")  # a row for each partition
    offsets = counts.withColumn("_shift", F.sum("_n").over(along) - F.col("_n") - F.col("_least"))
    if series:
        offsets = offsets.select(F.col("_part").alias("_p"), F.col(series).alias("_s"), "_shift")
        out = rows.hint("merge").join(offsets, (F.col("_part") == F.col("_p")) & F.col(series).eqNullSafe(F.col("_s")))
    else:
        out = rows.join(F.broadcast(offsets.select(F.col("_part").alias("_p"), "_shift")), F.col("_part") == F.col("_p"))
    return out.withColumn("idx", F.col("_shift") + F.col("_local")).select(*df.columns, "idx")


def table_rows(spark: SparkSession, sf_dir: str, columns: list[Column]) -> DataFrame:
    """The order keys and, under their names, the values of columns of one table and order."""
    return source(spark, sf_dir, columns[0]).selectExpr(*columns[0].keys, *(f"{c.expr} as v_{c.name}" for c in columns))


def source(spark: SparkSession, sf_dir: str, column: Column) -> DataFrame:
    """The table of a column; elements of embeddings are rows."""
    rows = spark.read.parquet(f"{sf_dir}/{column.table}.parquet")
    return rows.select("vec_id", "label", F.posexplode("embedding").alias("pos", "x")) if column.table == "embeddings" else rows


def same_order(columns: list[Column]) -> list[list[Column]]:
    """Columns grouped by table and order: each group needs one sort."""
    groups: dict[tuple, list[Column]] = {}
    for c in columns:
        groups.setdefault((c.table, c.keys), []).append(c)
    return list(groups.values())


def numbered(spark: SparkSession, sf_dir: str, column: Column, cfg: CodecConfig) -> DataFrame:
    """idx, vec, rg, x of a column in its order."""
    return numbered_table(spark, sf_dir, [column], cfg).withColumnRenamed(f"v_{column.name}", "x")


def numbered_table(spark: SparkSession, sf_dir: str, columns: list[Column], cfg: CodecConfig) -> DataFrame:
    """idx, vec, rg and v_<name> of columns of one table and order, after one sort."""
    at = F.col("idx")
    rows = global_index(table_rows(spark, sf_dir, columns), [*columns[0].keys])
    return rows.select("idx", F.floor(at / cfg.vector).alias("vec"), F.floor(at / cfg.rg_values).alias("rg"), *(f"v_{c.name}" for c in columns))


def cut(values: np.ndarray, null: np.ndarray | None, cfg: CodecConfig) -> tuple[list[np.ndarray], list[tuple[int, bytes | None]]]:
    """Vectors without their nulls, and for each the number of nulls and which places hold a value (None: all)."""
    vectors, validity = [], []
    for i in range(0, len(values), cfg.vector):
        v = values[i : i + cfg.vector]
        if null is None or not null[i : i + cfg.vector].any():
            vectors.append(v)
            validity.append((0, None))
        else:
            here = ~null[i : i + cfg.vector]
            vectors.append(v[here])
            validity.append((int((~here).sum()), np.packbits(here, bitorder="little").tobytes()))
    return vectors, validity


def numpy_of(array: pa.Array) -> tuple[np.ndarray, np.ndarray | None]:
    """Values (nulls as 0) and the mask of nulls, None where there is none; bits of values are kept."""
    if isinstance(array, pa.ChunkedArray):
        array = array.combine_chunks()
    dtype = np.float32 if pa.types.is_float32(array.type) else np.float64
    if not array.null_count:
        return array.to_numpy(zero_copy_only=True), None
    null = np.asarray(array.is_null())
    buffers = array.buffers()
    values = np.frombuffer(buffers[1], dtype)[array.offset : array.offset + len(array)].copy()
    values[null] = 0
    return values, null


def blocks(batches: Iterator[pa.RecordBatch], size: int) -> Iterator[pa.Array]:
    """The first column of all batches, cut anew into arrays of ``size`` (the last may be shorter)."""
    held: list[pa.Array] = []
    count = 0
    for batch in batches:
        array = batch.column(0)
        while count + len(array) >= size:
            need = size - count
            yield pa.concat_arrays([*held, array[:need]])
            array, held, count = array[need:], [], 0
        if len(array):
            held.append(array)
            count += len(array)
    if held:
        yield pa.concat_arrays(held)


def by_physical_group(df: DataFrame, x: str, cfg: CodecConfig, fn: Callable[[int, pa.Array], pa.RecordBatch], schema: str) -> DataFrame:
    """``fn(rg, values)`` on row-groups of each task's rows as they come: one stage, no shuffle.

    Row-group ids are unique and ascend with the input splits.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        first = TaskContext.get().partitionId() << 32
        for i, array in enumerate(blocks(batches, cfg.rg_values)):
            yield fn(first + i, array)

    return df.select(x).mapInArrow(run, schema)


def _stretches(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[pa.Scalar, Iterator[pa.RecordBatch]]]:
    """Consecutive rows of equal first column, as (its value, batches of the second column)."""
    parts = ((batch.column(0)[a], batch.slice(a, b - a).select([1])) for batch in batches for a, b in _edges(batch.column(0)))
    for _, same in groupby(parts, key=lambda p: p[0].as_py()):
        first = next(same)
        yield first[0], chain([first[1]], (p[1] for p in same))


def _edges(column: pa.Array) -> Iterator[tuple[int, int]]:
    codes = column.dictionary_encode(null_encoding="encode").indices.to_numpy()
    at = [0, *(np.flatnonzero(np.diff(codes)) + 1).tolist(), len(codes)] if len(codes) else [0]
    return zip(at[:-1], at[1:], strict=True)


def by_sorted_group(df: DataFrame, x: str, order_by: list[str], cfg: CodecConfig, fn: Callable[[int, pa.Array], pa.RecordBatch], schema: str, series: str | None = None) -> DataFrame:
    """The same on row-groups of the given order, after one range shuffle: a row-group ends with its sorted partition.

    Row-group ids are unique and ascend in the order (of series, then within each). With ``series`` a
    row-group ends with its series as well, and the result has the series as its first column.
    """
    keys = ([series] if series else []) + list(order_by)
    ranged = df.select(*dict.fromkeys([*keys, x])).repartitionByRange(*keys).sortWithinPartitions(*keys)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rg = TaskContext.get().partitionId() << 32
        for name, same in _stretches(batches) if series else [(None, batches)]:
            for array in blocks(same, cfg.rg_values):
                out = fn(rg, array)
                yield out.add_column(0, "series", pa.array([name.as_py()] * len(out), pa.string())) if series else out
                rg += 1

    return ranged.select(*([F.col(series).cast("string").alias("series")] if series else []), x).mapInArrow(run, ("series string, " if series else "") + schema)


def by_ordered_groups(df: DataFrame, xs: list[str], order_by: list[str], cfg: CodecConfig, fn: Callable[[int, dict[str, pa.Array]], pa.RecordBatch], schema: str, series: str | None = None) -> DataFrame:
    """``fn(rg, values by column)`` on row-groups cut every ``rg_values`` values of the order, so that only the last one of a sequence is short.

    One sort serves all columns. A row-group is one group of a second shuffle, of bounded size. With
    ``series`` every series is a sequence of its own, and the result has it as its first column.
    """
    names = ([series] if series else []) + [*dict.fromkeys([*order_by, *xs])]
    rows = global_index(df.select(*names), order_by, series)
    rows = rows.select(*([series] if series else []), F.floor(F.col("idx") / cfg.rg_values).alias("rg"), "idx", *(F.col(x).alias(f"x{i}") for i, x in enumerate(xs)))

    def run(key: tuple, table: pa.Table) -> pa.Table:
        table = table.sort_by("idx")
        out = pa.Table.from_batches([fn(key[-1].as_py(), {x: table.column(f"x{i}").combine_chunks() for i, x in enumerate(xs)})])
        if series:
            out = out.add_column(0, "series", pa.array([key[0].as_py()] * len(out), pa.string()))
        return out

    return rows.groupBy(*([series] if series else []), "rg").applyInArrow(run, ("series string, " if series else "") + schema)


def by_ordered_group(df: DataFrame, x: str, order_by: list[str], cfg: CodecConfig, fn: Callable[[int, pa.Array], pa.RecordBatch], schema: str, series: str | None = None) -> DataFrame:
    """The same for one column: ``fn(rg, values)``."""
    return by_ordered_groups(df, [x], order_by, cfg, lambda rg, columns: fn(rg, columns[x]), schema, series)
