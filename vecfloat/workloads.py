"""The experiments on speed: kernels on cached vectors, and scans, sums and compression end to end."""

from __future__ import annotations

import os
import time
from collections.abc import Callable
from statistics import median

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from vecfloat import baselines
from vecfloat.baselines import CODECS
from vecfloat.columns import COLUMNS
from vecfloat.config import CodecConfig
from vecfloat.kernels import decimal, intcodecs, rowgroup
from vecfloat.operators import table
from vecfloat.operators.layout import source
from vecfloat.scratch import arrow_batch_bytes, file_system

#: Five columns of different nature.
SCANNED = ("price", "totalprice", "value", "revenue", "tax")
#: Codecs that are read and written end to end beside ours.
COMPETING = ("XPREV", "XFLAG", "XWIN", "XBYTE", "DECV", "XERASE", "BLOCKZ")
# A few numbers a row: the number of rows alone bounds batches, as Spark's check of bytes at every row costs more than the codec. Vectors
# come in small batches, so that Spark reads the next ones while a worker decodes.
_BY_COUNT, _VECTORS = 2**31 - 1, 4 << 20


def cpu_seconds() -> float:
    """CPU time so far of this process, the JVM it started and all Python workers: Linux's own accounts of the process tree."""
    parents, spent = {}, {}
    for pid in filter(str.isdigit, os.listdir("/proc")):
        try:
            with open(f"/proc/{pid}/stat") as f:
                fields = f.read().rsplit(")", 1)[1].split()
        except OSError:  # ended meanwhile
            continue
        parents[int(pid)] = int(fields[1])
        spent[int(pid)] = sum(map(int, fields[11:15]))  # own time and that of children that ended
    mine = {os.getpid()}
    for pid in parents:
        at, seen = pid, []
        while at in parents and at not in mine and at not in seen:
            seen.append(at)
            at = parents[at]
        if at in mine:
            mine.update(seen)
    return sum(spent.get(p, 0) for p in mine) / os.sysconf("SC_CLK_TCK")


def measured(fn: Callable[[], object], runs: int = 3) -> tuple[float, float]:
    """Median seconds and CPU seconds of warm runs: the first run is not counted."""
    fn()
    took, spent = [], []
    for _ in range(runs):
        cpu, began = cpu_seconds(), time.perf_counter()
        fn()
        took.append(time.perf_counter() - began)
        spent.append(cpu_seconds() - cpu)
    return round(median(took), 3), round(median(spent), 2)


def column_rows(spark: SparkSession, sf_dir: str, name: str, repeat: int = 1) -> DataFrame:
    """The column ``x``, repeated so many times; the copies come out of a generator, not a join."""
    rows = source(spark, sf_dir, COLUMNS[name]).selectExpr(f"{COLUMNS[name].expr} as x")
    return rows.withColumn("_copy", F.explode(F.sequence(F.lit(1), F.lit(repeat)))).select("x") if repeat > 1 else rows


def comp(rows: DataFrame, path: str, scheme: str = "ADAPT", cfg: CodecConfig = CodecConfig()) -> None:
    """Compress and write with metadata."""
    with arrow_batch_bytes(rows.sparkSession, _BY_COUNT):
        table.compress(rows, "x", cfg=cfg, scheme=scheme).write.mode("overwrite").option("compression", "none").parquet(path)


def comp_baseline(rows: DataFrame, path: str, codec: str, cfg: CodecConfig = CodecConfig()) -> None:
    """The same under a codec compared with: a row for each row-group."""
    with arrow_batch_bytes(rows.sparkSession, _BY_COUNT):
        baselines.encoded(rows, "x", codec, cfg=cfg).write.mode("overwrite").option("compression", "none").parquet(path)


def comp_parquet(rows: DataFrame, path: str, codec: str) -> None:
    """The same values in plain Parquet pages: ``none`` is raw, ``zstd`` the block codec of the file format."""
    rows.write.mode("overwrite").option("compression", codec).option("parquet.enable.dictionary", "false").parquet(path)


def parquet_sizes(rows: DataFrame, folder: str, codecs=("none", "snappy", "gzip", "lz4", "zstd")) -> dict[str, int]:
    """Bytes of the column under each general-purpose codec of the file format."""
    spark, out = rows.sparkSession, {}
    for codec in codecs:
        path = f"{folder}/{codec}"
        comp_parquet(rows, path, codec)
        system, where = file_system(spark, path)
        out[codec] = system.getContentSummary(where).getLength()
    return out


def scan_coded(spark: SparkSession, path: str, fused: bool = True) -> tuple:
    """Decode every vector and touch every value."""
    with arrow_batch_bytes(spark, _VECTORS):
        return tuple(table.aggregate(spark.read.schema(table.FRAME).parquet(path), fused, touch_only=True).select("n", "low", "high").first())


def sum_coded(spark: SparkSession, path: str) -> tuple:
    """Decode and sum; partial sums leave the workers."""
    with arrow_batch_bytes(spark, _VECTORS):
        return tuple(table.aggregate(spark.read.schema(table.FRAME).parquet(path), scale=0).select("n", "total").first())


def scan_baseline(spark: SparkSession, path: str, cfg: CodecConfig = CodecConfig(), touch_only: bool = True) -> tuple:
    """The same for a codec compared with."""
    with arrow_batch_bytes(spark, _VECTORS):
        return tuple(baselines.aggregate(spark.read.parquet(path), cfg, touch_only).first())


def scan_raw(spark: SparkSession, path: str) -> tuple:
    return tuple(spark.read.schema("x double").parquet(path).agg(F.count("x"), F.min("x"), F.max("x")).first())


def sum_raw(spark: SparkSession, path: str) -> tuple:
    return tuple(spark.read.schema("x double").parquet(path).agg(F.count("x"), F.sum("x")).first())


def _rate(fn, n: int, least_s: float = 0.2) -> float:
    """Millions of values a second of one core, over as many repetitions as fill the time."""
    fn()
    times, began = 0, time.perf_counter()
    while (took := time.perf_counter() - began) < least_s:
        fn()
        times += 1
    return round(n * times / took / 1e6, 3)


def micro(x: np.ndarray, cfg: CodecConfig = CodecConfig(), codecs=("ADAPT", "XPREV", "XFLAG", "XWIN", "XBYTE", "DECV", "XERASE", "BLOCKZ")) -> dict[str, dict[str, float]]:
    """Compress and decompress rates of each codec on the same values in memory."""
    out = {}
    for name in codecs:
        codec = CODECS[name]
        raw = codec.encode(x, cfg)[1]
        out[name] = {"compress": _rate(lambda c=codec: c.encode(x, cfg), len(x)), "decompress": _rate(lambda c=codec, r=raw: c.decode(r, len(x), cfg, x.dtype), len(x))}
    return out


def fusion(cfg: CodecConfig = CodecConfig(), widths=range(1, 53, 3), vectors: int = 100) -> dict[int, float]:
    """Rate of decoding with unpacking, base and both powers in one kernel over that of one kernel after the other, by width."""
    rng, out = np.random.default_rng(0), {}
    for w in widths:
        x = rng.integers(0, 1 << w, (vectors, cfg.vector), dtype=np.int64)
        x[:, 0], x[:, 1] = 0, (1 << w) - 1
        base, width, parts = intcodecs.ffor_rows(x)
        raw = np.ascontiguousarray(parts[0][1])
        once = [lambda f=fused: decimal.decode(raw, cfg.vector, int(width[0]), base, 14, 12, f) for fused in (True, False)]
        rates = [[_rate(fn, x.size, 0.02) for fn in once] for _ in range(3)]  # by turns
        out[w] = round(median(a / b for a, b in rates), 3)
    return out


def implementations(x: np.ndarray, cfg: CodecConfig = CodecConfig()) -> dict[str, float]:
    """Decimal encoding of one vector: numpy on whole vectors, and plain Python value by value; magic and library rounding."""
    v = x[: cfg.vector]
    e, f = np.array(14), np.array(12)

    def scalar() -> list[int]:
        return [round(float(a) * 1e14 * 1e-12) for a in v]

    return {
        "vectorised_magic": _rate(lambda: decimal.to_integers(v, e, f, "magic"), len(v)),
        "vectorised_rint": _rate(lambda: decimal.to_integers(v, e, f, "rint"), len(v)),
        "scalar": _rate(scalar, len(v)),
    }


def sampling_overhead(x: np.ndarray, cfg: CodecConfig = CodecConfig()) -> float:
    """Share of the time of compressing full vectors that level-2 sampling takes."""
    full = x[: len(x) // cfg.vector * cfg.vector].reshape(-1, cfg.vector)
    candidates = [(e, f) for e, f, _ in decimal.level1(x[: cfg.rg_values], cfg)[0]]
    if len(candidates) == 1:
        return 0.0
    began = time.perf_counter()
    pairs, _ = decimal.level2(full, candidates, cfg)
    middle = time.perf_counter()
    decimal.encode(full, pairs, cfg)
    return round((middle - began) / (time.perf_counter() - began), 3)


def front_bits_speed(decimals: np.ndarray, reals: np.ndarray, cfg: CodecConfig = CodecConfig()) -> dict[str, float]:
    """How many times slower the front-bits codec is than the decimal one, to compress and to decompress."""
    rate = {}
    for name, x, scheme in (("DEC", decimals, "DEC"), ("FRB", reals, "FRB")):
        vectors = [x[i : i + cfg.vector] for i in range(0, len(x), cfg.vector)]
        block = rowgroup.encode_group(vectors, cfg, scheme)
        rate[name] = (_rate(lambda v=vectors, s=scheme: rowgroup.encode_group(v, cfg, s), len(x)), _rate(lambda b=block: rowgroup.decode(b), len(x)))
    return {"compress": round(rate["DEC"][0] / rate["FRB"][0], 2), "decompress": round(rate["DEC"][1] / rate["FRB"][1], 2)}
