"""A Spark data source over compressed columns: ``spark.read.format('vecfloat')``.

Options: ``path``, a folder that ``vecfloat.operators.table.write`` filled, and ``column``. Range filters on
the value are pushed to the zones of the vectors; Spark applies them again, as a zone only rules out.
The source reads files in Python workers, by Arrow's file systems: a folder that all executors can open, or
an address that Arrow has a client for. Elsewhere use ``table.read`` and ``table.scan``, which go through
Spark's own reader. A folder without the column, or not there, has no rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import pyarrow.fs as pafs
import pyarrow.parquet as pq
from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, Filter, GreaterThan, GreaterThanOrEqual, In, InputPartition, LessThan, LessThanOrEqual

from vecfloat.kernels import rowgroup
from vecfloat.operators.table import DECODED, with_nulls

_SCHEMA = "rg long, vec int, pos int, x double"
_READ = ["rg", "vec", *DECODED, "zmin", "zmax", "has_nan"]


def _system(path: str) -> tuple[pafs.FileSystem, str]:
    if "://" not in path and not path.startswith("file:"):
        return pafs.LocalFileSystem(), path
    if path.startswith("file:"):
        return pafs.LocalFileSystem(), "/" + path.removeprefix("file:").lstrip("/")
    try:
        return pafs.FileSystem.from_uri(path)
    except (pa.ArrowException, OSError) as error:
        raise ValueError(f"Arrow cannot open {path}; read it with vecfloat.operators.table.read, which goes through Spark ({error})") from error


class _File(InputPartition):
    def __init__(self, path: str, lo: float | None, hi: float | None):
        self.path, self.lo, self.hi = path, lo, hi


class _Reader(DataSourceReader):
    def __init__(self, options):
        self.folder, self.column = options["path"].rstrip("/"), options["column"]
        system, path = _system(self.folder)
        found = system.get_file_info(pafs.FileSelector(f"{path}/column_name={self.column}", allow_not_found=True))
        self.files = sorted(f.base_name for f in found if f.base_name.endswith(".parquet"))
        self.lo: float | None = None
        self.hi: float | None = None

    def pushFilters(self, filters: list[Filter]) -> Iterator[Filter]:
        for f in filters:
            if getattr(f, "attribute", None) == ("x",):
                v = getattr(f, "value", None)
                if isinstance(f, (GreaterThan, GreaterThanOrEqual, EqualTo)) and v == v:
                    self.lo = v if self.lo is None else max(self.lo, v)
                if isinstance(f, (LessThan, LessThanOrEqual, EqualTo)) and v == v:
                    self.hi = v if self.hi is None else min(self.hi, v)
                if isinstance(f, In) and f.value and all(v is not None and v == v for v in f.value):
                    self.lo = min(f.value) if self.lo is None else max(self.lo, min(f.value))
                    self.hi = max(f.value) if self.hi is None else min(self.hi, max(f.value))
            yield f  # zones only rule vectors out

    def partitions(self) -> list[InputPartition]:
        return [_File(f, self.lo, self.hi) for f in self.files] or [_File("", None, None)]

    def read(self, partition: _File) -> Iterator[pa.RecordBatch]:
        if partition is None or not partition.path:
            return
        system, path = _system(self.folder)
        with system.open_input_file(f"{path}/column_name={self.column}/{partition.path}") as opened:
            for batch in pq.ParquetFile(opened).iter_batches(batch_size=256, columns=_READ):
                keep = pa.array(np.ones(len(batch), bool))
                if partition.lo is not None:
                    nan = batch.column("has_nan") if partition.hi is None else pa.array(np.zeros(len(batch), bool))
                    keep = pc.and_(keep, pc.or_(pc.fill_null(pc.greater_equal(batch.column("zmax"), partition.lo), False), nan))
                if partition.hi is not None:
                    keep = pc.and_(keep, pc.fill_null(pc.less_equal(batch.column("zmin"), partition.hi), False))
                block = batch.filter(keep)
                if not block.num_rows:
                    continue
                x, size = with_nulls(block, rowgroup.decode(block)[0])
                row = pa.array(np.repeat(np.arange(len(size)), size))
                pos = np.arange(len(x)) - np.repeat(np.cumsum(size) - size, size)
                yield pa.RecordBatch.from_arrays([block.column("rg").take(row), block.column("vec").take(row), pa.array(pos.astype(np.int32)), x.cast(pa.float64())], ["rg", "vec", "pos", "x"])


class VecfloatSource(DataSource):
    """Values in their places within their vector, nulls as nulls."""

    @classmethod
    def name(cls) -> str:
        return "vecfloat"

    def schema(self) -> str:
        return _SCHEMA

    def reader(self, schema) -> DataSourceReader:
        return _Reader(self.options)


def register(spark: SparkSession) -> None:
    """Make the source known, and let Spark hand it the filters: a setting of the session that stays."""
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    spark.dataSource.register(VecfloatSource)
