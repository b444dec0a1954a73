"""Tables written once and read again, in the folder all executors share."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid
from collections.abc import Callable, Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession

_own: list[str] = []
_scopes: list[list[str]] = []
_given: list[str] = []
_BATCH_BYTES = "spark.sql.execution.arrow.maxBytesPerBatch"


def shared_path(spark: SparkSession, label: str) -> str:
    """A new path below ``spark.checkpoint.dir``; where that is unset, on a local master only, below a temporary folder."""
    top = spark.conf.get("spark.checkpoint.dir", None)
    if not top:
        if not spark.sparkContext.master.startswith("local["):
            raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
        if not _own:
            _own.append(tempfile.mkdtemp(prefix="vecfloat-"))
            atexit.register(shutil.rmtree, _own[0], ignore_errors=True)
        top = f"file://{_own[0]}"
    path = f"{top.rstrip('/')}/vecfloat/{label}-{uuid.uuid4().hex}"
    if not _given:
        atexit.register(_clear)
    _given.append(path)
    for scope in _scopes:
        scope.append(path)
    return path


def _clear() -> None:
    """At the end of the process: what it wrote below the shared folder goes with it, if its session still runs."""
    spark = SparkSession.getActiveSession()
    for path in _given if spark is not None else []:
        try:
            delete(spark, path)
        except Exception:  # noqa: BLE001, PERF203: the session is going down
            return


def file_system(spark: SparkSession, path: str) -> tuple:
    """Hadoop's file system of ``path``, and the path for it."""
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    return where.getFileSystem(spark._jsc.hadoopConfiguration()), where


def delete(spark: SparkSession, path: str) -> None:
    system, where = file_system(spark, path)
    system.delete(where, True)


def own_batch_bytes(spark: SparkSession) -> str | None:
    """The bound that the session was given, None where it has Spark's default."""
    return spark.conf.getAll.get(_BATCH_BYTES)


def bound_batches(spark: SparkSession, most: int) -> None:
    """For plans that run later: a session without a bound of its own gets this one, any other keeps its own."""
    if own_batch_bytes(spark) is None:
        spark.conf.set(_BATCH_BYTES, str(most))


@contextmanager
def arrow_batch_bytes(spark: SparkSession, most: int) -> Iterator[None]:
    """Bound the bytes of Arrow batches of the actions inside; the session's own value, or its having none, is put back."""
    before = own_batch_bytes(spark)
    spark.conf.set(_BATCH_BYTES, str(most))
    try:
        yield
    finally:
        spark.conf.unset(_BATCH_BYTES) if before is None else spark.conf.set(_BATCH_BYTES, before)


def written(df: DataFrame, label: str, compression: str = "zstd") -> DataFrame:
    """Write ``df`` to the shared folder and read it again: cuts lineage, survives lost executors."""
    path = shared_path(df.sparkSession, label)
    df.write.option("compression", compression).parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._written_at = path
    return out


def discard(*tables: DataFrame) -> None:
    """Delete written tables that no later plan reads."""
    for df in tables:
        path = getattr(df, "_written_at", None)
        if path:
            delete(df.sparkSession, path)


def settled(spark: SparkSession, make: Callable[[], DataFrame], label: str) -> DataFrame:
    """The result of ``make``, written; everything else that was written on the way is deleted."""
    mine: list[str] = []
    _scopes.append(mine)
    out = None
    try:
        out = written(make(), label)
    finally:
        _scopes[:] = [s for s in _scopes if s is not mine]
        for path in mine:
            if out is None or path != out._written_at:
                delete(spark, path)
    return out
