"""Streams: running them to their end, and compressing series as they arrive."""

from __future__ import annotations

from collections.abc import Iterator
from contextlib import contextmanager

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

from vecfloat.config import CodecConfig
from vecfloat.functions.udfs import decode_array
from vecfloat.kernels import rowgroup
from vecfloat.scratch import shared_path

ROCKSDB = "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"


@contextmanager
def rocksdb(spark: SparkSession) -> Iterator[None]:
    """State on disk while a query starts; the settings are put back."""
    wanted = {"spark.sql.streaming.stateStore.providerClass": ROCKSDB, "spark.sql.streaming.stateStore.rocksdb.allowFAllocate": "false"}
    before = {k: spark.conf.get(k, None) for k in wanted}
    for k, v in wanted.items():
        spark.conf.set(k, v)
    try:
        yield
    finally:
        for k, v in before.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)


def run_available(stream: DataFrame, mode: str = "append", path: str | None = None) -> DataFrame:
    """Run a streaming query over what is there and return its result as a table.

    Every micro-batch is written to a folder of its own, overwritten when the batch is run again. In
    ``complete`` mode the last batch is the result, otherwise all of them are.
    """
    spark = stream.sparkSession
    path = path or shared_path(spark, "stream")
    out = f"{path}/out"
    last: list[int] = []

    def sink(rows: DataFrame, batch: int) -> None:
        rows.write.mode("overwrite").parquet(f"{out}/{batch:08d}")
        last.append(batch)

    with rocksdb(spark):
        stream.writeStream.outputMode(mode).trigger(availableNow=True).option("checkpointLocation", f"{path}/checkpoint").foreachBatch(sink).start().awaitTermination()
    schema = T.StructType([T.StructField(f.name, f.dataType) for f in stream.schema.fields])
    if not last:
        return spark.createDataFrame([], schema)
    if mode == "complete":
        return spark.read.schema(schema).parquet(f"{out}/{last[-1]:08d}")
    return spark.read.schema(schema).option("recursiveFileLookup", "true").parquet(out)


def file_stream(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    """A table's files as a stream, whether it is a file or a folder (a glob may name either)."""
    schema = spark.read.parquet(f"{sf_dir}/{table}.parquet").schema
    return spark.readStream.schema(schema).parquet(f"{sf_dir}/{table}.[p]arquet")


FRAME = "series string, rg long, vec int, n int, n_null int, payload binary, scheme string, bits long, first_ts timestamp, last_ts timestamp"


class VectorBuffer(StatefulProcessor):
    """Holds fewer values of a series than a vector; every full vector leaves compressed, nulls counted as values and kept as a bitmap.

    A row-group's candidates are sampled from its first vector and kept for the following ones; after
    ``rg_vectors`` vectors they are sampled anew. When the watermark passes the last value held, the rest
    leaves as a short vector.
    """

    _HELD = ["ts", "x", "missing"]

    def __init__(self, cfg: CodecConfig):
        self.cfg = cfg

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.handle = handle
        self.held = handle.getListState("held", "ts timestamp, x double, missing boolean")
        self.place = handle.getValueState("place", "n long, candidates string")

    def _emit(self, series: str, part: pd.DataFrame) -> pd.DataFrame:
        missing = part.missing.to_numpy(bool)
        x = part.x.to_numpy(np.float64)[~missing]
        n, known = self.place.get() if self.place.exists() else (0, "")
        vec = n % self.cfg.rg_vectors
        if vec == 0 or not known:
            chosen = rowgroup.choose([x], self.cfg)
            candidates = [(e, f) for e, f, _ in chosen["candidates"]]
            known = chosen["scheme"] + ";" + " ".join(f"{e},{f}" for e, f in candidates)
        scheme, pairs = known.split(";")
        if scheme == "FRB":
            block = rowgroup.encode_frb([x], self.cfg)
        else:
            block = rowgroup.encode_dec([x], [tuple(map(int, p.split(","))) for p in pairs.split()], self.cfg)
        if missing.any():
            for name, value in (("n_null", pa.array([int(missing.sum())], pa.int32())), ("validity", pa.array([np.packbits(~missing, bitorder="little").tobytes()], pa.binary()))):
                block = block.set_column(block.schema.get_field_index(name), name, value)
        self.place.update((n + 1, known))
        return pd.DataFrame(
            {
                "series": [series], "rg": [n // self.cfg.rg_vectors], "vec": [vec], "n": [len(x)], "n_null": [int(missing.sum())], "payload": [rowgroup.serialize(block)], "scheme": block.column("scheme").to_pylist(),
                "bits": block.column("payload_bits").to_pylist(), "first_ts": [part.ts.iloc[0]], "last_ts": [part.ts.iloc[-1]],
            }
        )

    def _waiting(self) -> list[pd.DataFrame]:
        return [pd.DataFrame(list(self.held.get()), columns=self._HELD)] if self.held.exists() else []

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        parts = self._waiting()
        new = pd.concat([p[self._HELD] for p in rows]).sort_values(["ts", "missing", "x"], kind="stable")
        all_rows = pd.concat([*parts, new], ignore_index=True)
        size, start = self.cfg.vector, 0
        while len(all_rows) - start >= size:
            yield self._emit(key[0], all_rows.iloc[start : start + size])
            start += size
        rest = all_rows.iloc[start:]
        self.held.clear()
        for timer in self.handle.listTimers():
            self.handle.deleteTimer(timer)
        if len(rest):
            self.held.put([(pd.Timestamp(t).to_pydatetime(), float(v), bool(m)) for t, v, m in zip(rest.ts, rest.x, rest.missing, strict=True)])
            self.handle.registerTimer(int(pd.Timestamp(rest.ts.iloc[-1]).tz_localize("UTC").timestamp() * 1000))

    def handleExpiredTimer(self, key, timerValues, expiredTimerInfo) -> Iterator[pd.DataFrame]:
        for rest in self._waiting():
            self.held.clear()
            yield self._emit(key[0], rest)

    def close(self) -> None:
        pass


def compress_stream(stream: DataFrame, series: str, ts: str, x: str, cfg: CodecConfig = CodecConfig(), lateness: str = "1 hour") -> DataFrame:
    """A stream of values -> a stream of compressed vectors, one sequence for each series (null a series of its own).

    Values later than ``lateness`` behind the newest are dropped by the watermark. Values of one
    micro-batch are taken in the order of ``ts``. Null values stay null; a null ``ts`` has no place and is left out.
    """
    rows = stream.where(F.col(ts).isNotNull()).select(
        F.col(series).cast("string").alias("series"), F.col(ts).alias("ts"), F.coalesce(F.col(x).cast("double"), F.lit(0.0)).alias("x"), F.col(x).isNull().alias("missing")
    )
    return rows.withWatermark("ts", lateness).groupBy("series").transformWithStateInPandas(VectorBuffer(cfg), outputStructType=FRAME, outputMode="Append", timeMode="EventTime")


def decompress_stream(vectors: DataFrame) -> DataFrame:
    """series, rg, vec, pos, x of the vectors that ``compress_stream`` gave, nulls in their places."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for series, rg, vec, raw in zip(*batch.columns, strict=True):
                x = decode_array(raw.as_py())
                same = [pa.repeat(v, len(x)) for v in (series, rg, vec)]
                yield pa.RecordBatch.from_arrays([*same, pa.array(np.arange(len(x), dtype=np.int32)), x], ["series", "rg", "vec", "pos", "x"])

    return vectors.select("series", "rg", "vec", "payload").mapInArrow(run, "series string, rg long, vec int, pos int, x double")
