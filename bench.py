"""Headline workloads: one JSON line with seconds for each.

BENCH_SF_DIR names the tables, BENCH_CPUS the cores. Every figure is the median of warm runs; the first run
of each is not counted. ``scan_*``, ``sum_*`` and ``comp_*`` run on a column repeated to BENCH_VALUES million values,
under the adaptive codec, raw Parquet and zstd Parquet, and on one shorter column under the codecs compared with
(BENCH_COMPETING=0 leaves those out, BENCH_ONLY_SCANS=1 all that is not end to end).
"""

from __future__ import annotations

import json
import os
import shutil
import sys
import tempfile
import time
from statistics import median

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))

import numpy as np  # noqa: E402
import pyarrow.parquet as pq  # noqa: E402
from pyspark.sql import SparkSession  # noqa: E402

from vecfloat import workloads as w  # noqa: E402
from vecfloat.queries import QUERIES  # noqa: E402

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = int(os.environ.get("BENCH_CPUS", "8"))
VALUES = int(float(os.environ.get("BENCH_VALUES", "32")) * 1e6)
SAMPLED = [
    "dec_encode_events_value", "fixed_pair_price", "sampling_level2_price", "sampling_level2_totalprice", "adaptive_choice", "frb_params_angle", "visible_precision_price", "success_best_e_vector_value",
    "profile_xor_zeros_value", "profile_table", "scan_price", "sum_encoded_price", "skip_range_price", "agg_group", "join_inner_smj", "join_star5", "window_rank_family", "f32_frb_embeddings", "ratio_xbyte",
]


def session() -> SparkSession:
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]")
        .config("spark.sql.shuffle.partitions", str(CPUS))
        .config("spark.driver.memory", "12g")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.sql.execution.arrow.maxRecordsPerBatch", "102400")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def run_query(spark: SparkSession, key: str) -> None:
    QUERIES[key](spark, SF_DIR).write.format("noop").mode("overwrite").save()


def sampled_queries(spark: SparkSession) -> tuple[dict[str, float], dict[str, float]]:
    """Warm medians, and the first run of each, in seconds."""
    warm, cold = {}, {}
    for key in SAMPLED:
        began = time.perf_counter()
        run_query(spark, key)
        cold[key] = round(time.perf_counter() - began, 3)
        took = []
        for _ in range(5 if cold[key] < 2 else 3):
            began = time.perf_counter()
            run_query(spark, key)
            took.append(time.perf_counter() - began)
        warm[key] = round(median(took), 3)
    return warm, cold


def whole_stage_code(spark: SparkSession, runs: int = 3) -> dict[str, float]:
    """Warm medians of an expression query with and without whole-stage code, by turns."""
    took: dict[str, list[float]] = {"true": [], "false": []}
    for _ in range(runs + 1):
        for setting, out in took.items():
            spark.conf.set("spark.sql.codegen.wholeStage", setting)
            began = time.perf_counter()
            run_query(spark, "fixed_pair_price")
            out.append(time.perf_counter() - began)
    spark.conf.set("spark.sql.codegen.wholeStage", "true")
    return {"with": round(median(took["true"][1:]), 3), "without": round(median(took["false"][1:]), 3)}


def end_to_end(spark: SparkSession, folder: str) -> tuple[dict, dict, dict]:
    """Seconds of COMP, SCAN, SUM; million values a second and core; million values a CPU second."""
    seconds, wall, cpu = {}, {}, {}

    def note(key: str, n: int, got: tuple[float, float]) -> None:
        seconds[key], spent = got
        wall[key], cpu[key] = round(n / got[0] / CPUS / 1e6, 2), round(n / max(spent, 0.01) / 1e6, 2)

    for name in w.SCANNED:
        repeat = max(1, round(VALUES / w.column_rows(spark, SF_DIR, name).count()))
        rows = w.column_rows(spark, SF_DIR, name, repeat).repartition(CPUS).cache()
        n, path = rows.count(), f"{folder}/{name}"
        note(f"comp_adapt_{name}", n, w.measured(lambda r=rows, p=path: w.comp(r, f"{p}/adapt")))
        note(f"comp_raw_{name}", n, w.measured(lambda r=rows, p=path: w.comp_parquet(r, f"{p}/raw", "none")))
        note(f"comp_blockz_{name}", n, w.measured(lambda r=rows, p=path: w.comp_parquet(r, f"{p}/blockz", "zstd")))
        rows.unpersist()
        for kind in ("adapt", "raw", "blockz"):
            scan, total = (w.scan_coded, w.sum_coded) if kind == "adapt" else (w.scan_raw, w.sum_raw)
            note(f"scan_{kind}_{name}", n, w.measured(lambda p=f"{path}/{kind}", f=scan: f(spark, p)))
            note(f"sum_{kind}_{name}", n, w.measured(lambda p=f"{path}/{kind}", f=total: f(spark, p)))
        shutil.rmtree(path, ignore_errors=True)
    if os.environ.get("BENCH_COMPETING") == "0":
        return seconds, wall, cpu
    name = "value"
    rows = w.column_rows(spark, SF_DIR, name, 20).repartition(CPUS).cache()
    n = rows.count()
    for codec in w.COMPETING:
        path = f"{folder}/{codec}"
        note(f"comp_{codec.lower()}_{name}", n, w.measured(lambda p=path, c=codec: w.comp_baseline(rows, p, c), 1))
        note(f"scan_{codec.lower()}_{name}", n, w.measured(lambda p=path: w.scan_baseline(spark, p), 1))
        note(f"sum_{codec.lower()}_{name}", n, w.measured(lambda p=path: w.scan_baseline(spark, p, touch_only=False), 1))
    rows.unpersist()
    return seconds, wall, cpu


def kernels() -> dict:
    x = pq.read_table(f"{SF_DIR}/lineitem.parquet", columns=["l_extendedprice"]).column(0).to_numpy()[:102_400]
    totals = pq.read_table(f"{SF_DIR}/orders.parquet", columns=["o_totalprice"]).column(0).to_numpy()
    rates = w.micro(x)
    return {
        "kernel_million_values_per_second": rates,
        "kernel_nanoseconds_per_value": {c: {k: round(1e3 / v, 1) for k, v in r.items()} for c, r in rates.items()},
        "implementations": w.implementations(x),
        "fused_over_unfused": w.fusion(),
        "front_bits_times_slower": w.front_bits_speed(x, np.radians(x)),
        "level2_share_of_compression": w.sampling_overhead(totals),
    }


def main() -> None:
    spark = session()
    only_scans = bool(os.environ.get("BENCH_ONLY_SCANS"))
    folder = tempfile.mkdtemp(prefix="vecfloat-bench-")  # one machine: the bench runs on a local master
    more = {}
    try:
        run_query(spark, "dec_encode_events_value")  # starts the JVM's and Python's workers
        queries, cold = ({}, {}) if only_scans else sampled_queries(spark)
        if not only_scans:
            more["whole_stage_code"] = whole_stage_code(spark)
        seconds, wall, cpu = end_to_end(spark, folder)
    finally:
        shutil.rmtree(folder, ignore_errors=True)
    spark.stop()
    if not only_scans:
        more |= kernels()
    queries |= seconds
    line = {
        "metric": "headline_total", "value": round(sum(queries.values()), 3), "unit": "sec", "queries": queries, "sf": SF_DIR.rstrip("/").rsplit("sf", 1)[-1], "cpus": CPUS,
        "first_runs": cold, "million_values_per_second_core": wall, "million_values_per_cpu_second": cpu, **more,
    }
    print(json.dumps(line))


if __name__ == "__main__":
    main()
