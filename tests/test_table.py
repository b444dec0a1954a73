from __future__ import annotations

import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from vecfloat import baselines
from vecfloat.config import TEST_CONFIG as CFG
from vecfloat.functions import bits, dec_expr
from vecfloat.operators import table
from vecfloat.operators.layout import global_index
from vecfloat.plans.through import through_codec
from vecfloat.scratch import shared_path
from vecfloat.sources import datasource


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls, NaN, infinities, negative zero, over more than one row-group."""
    values = [None, float("nan"), float("inf"), float("-inf"), -0.0, 0.0, 1.25, 1 / 3] + [round(i * 0.37, 2) for i in range(12_000)]
    return spark.createDataFrame(list(enumerate(values)), "i long, x double").repartition(5)


def decoded(df):
    return [r.x for r in df.orderBy("rg", "vec", "pos").collect()]


@pytest.mark.parametrize("exact", [False, True])
@pytest.mark.parametrize("scheme", ["ADAPT", "DEC", "FRB", "CASC"])
def test_ordered_round_trip_with_nulls(odd, scheme, exact):
    want = [r.x for r in odd.orderBy("i").collect()]
    got = decoded(table.decompress(table.compress(odd, "x", ["i"], cfg=CFG, scheme=scheme, exact_cuts=exact)))
    assert len(got) == len(want)
    for a, b in zip(got, want, strict=True):
        assert (a is None and b is None) or (a is not None and b is not None and (a == b and math.copysign(1, a) == math.copysign(1, b) or a != a and b != b))


def test_physical_round_trip_is_one_stage(spark, odd):
    frame = table.compress(odd, "x", cfg=CFG)
    plan = frame._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange") == 1 and "RoundRobin" in plan  # the fixture's own repartition
    got, want = table.decompress(frame).groupBy("x").count(), odd.groupBy("x").count()
    assert got.exceptAll(want).isEmpty() and want.exceptAll(got).isEmpty()


def test_cascades_keep_nulls(spark):
    """A row-group with nulls cascades like any other."""
    df = spark.createDataFrame([(i, None if i % 5 == 0 else float(i // 500)) for i in range(8000)], "i long, x double")
    frame = table.compress(df, "x", ["i"], cfg=CFG, scheme="CASC", exact_cuts=True)
    assert {r.scheme for r in frame.select("scheme").collect()} <= {"RLE", "DRLE"}
    assert decoded(table.decompress(frame)) == [r.x for r in df.orderBy("i").collect()]


def test_one_shuffle_for_an_order(odd):
    """Without exact cuts: one exchange, by range, and nothing written on the way."""
    plan = table.compress(odd, "x", ["i"], cfg=CFG)._jdf.queryExecution().executedPlan().toString()
    assert plan.count("rangepartitioning") == 1 and plan.count("Exchange") == 1


def test_written_zones_reach_the_reader(spark):
    df = spark.createDataFrame([(i, i / 8) for i in range(40_000)], "i long, x double")
    path = shared_path(spark, "zones-test")
    table.write(table.compress(df, "x", ["i"], cfg=CFG, exact_cuts=True), path, "a")
    frame = table.read(spark, path, "a")
    plan = table.scan(frame, 100.0, 200.0)._jdf.queryExecution().executedPlan().toString()
    assert "GreaterThanOrEqual(zmax,100.0)" in plan and "LessThanOrEqual(zmin,200.0)" in plan and "payload_bits" not in plan.split("ReadSchema")[1]
    got = table.scan_totals(frame, 100.0, 200.0).first()
    assert (got.rows, got.low, got.high, got.scaled) == (801, 100.0, 200.0, sum(round(i / 8 * 100) for i in range(800, 1601))) and got.vectors_read <= 2
    at = table.value_at(frame, 0, 3, 17)
    assert "EqualTo(vec,3)" in at._jdf.queryExecution().executedPlan().toString() and at.first().x == (3 * 1024 + 17) / 8
    assert table.read(spark, path + "-absent", "a").count() == 0


def test_all_null_empty_and_tiny(spark):
    for rows in ([], [(1, None)], [(1, None), (2, None)], [(1, 2.5)]):
        df = spark.createDataFrame(rows, "i long, x double")
        for order in (["i"], None):
            frame = table.compress(df, "x", order, cfg=CFG)
            assert sorted(map(str, (r.x for r in table.decompress(frame).collect()))) == sorted(str(x) for _, x in rows)


def test_floats(spark):
    df = spark.createDataFrame([(i, float(np.float32(i / 7))) for i in range(3000)], "i long, x float")
    got = table.decompress(table.compress(df, "x", ["i"], cfg=CFG), float32=True)
    assert decoded(got) == [r.x for r in df.orderBy("i").collect()]


def test_series_are_sequences_of_their_own(spark):
    df = spark.createDataFrame([(f"s{i % 3}", i, i / 4) for i in range(4000)], "s string, i long, x double")
    loose = table.decompress(table.compress(df, "x", ["i"], series="s", cfg=CFG), ("series", "rg", "vec")).orderBy("rg", "vec", "pos").collect()
    for name in ("s0", "s1", "s2"):
        assert [r.x for r in loose if r.series == name] == [r.x for r in df.where(F.col("s") == name).orderBy("i").collect()]
    frame = table.compress(df, "x", ["i"], series="s", cfg=CFG, exact_cuts=True)
    assert {r.series: r.n for r in frame.groupBy("series").agg(F.sum("n").alias("n")).collect()} == {"s0": 1334, "s1": 1333, "s2": 1333}
    first = table.decompress(frame, ("series", "rg", "vec")).where("series = 's1' and rg = 0 and vec = 0").orderBy("pos").limit(3).collect()
    assert [r.x for r in first] == [0.25, 1.0, 1.75]


def test_global_index_has_no_gaps(spark):
    df = spark.range(10_000).select((F.col("id") * 7919 % 10_007).alias("k")).repartition(7)
    got = global_index(df, ["k"]).orderBy("idx").collect()
    assert [r.idx for r in got] == list(range(10_000)) and [r.k for r in got] == sorted(r.k for r in got)


@pytest.mark.parametrize(("lo", "hi"), [(100.0, 200.0), (None, 5.0), (4000.0, None), (7.77, 7.77), (1e9, 2e9)])
def test_scan_with_and_without_skipping(odd, lo, hi):
    frame = table.compress(odd, "x", ["i"], cfg=CFG).cache()
    a, b = (table.scan(frame, lo, hi, skip).groupBy("x").count() for skip in (True, False))
    assert a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()
    want = odd.where(" and ".join(([f"x >= {lo}D"] if lo is not None else []) + ([f"x <= {hi}D"] if hi is not None else []))).count()
    assert a.agg(F.coalesce(F.sum("count"), F.lit(0))).first()[0] == want
    stats = table.scan_stats(frame, lo, hi).first()
    assert stats.vectors_read <= stats.vectors and stats.bytes_read <= stats.bytes
    frame.unpersist()


def test_sum_of_integers_is_exact(spark):
    df = spark.createDataFrame([(i, round(i * 1.01 - 3000, 2)) for i in range(20_000)], "i long, x double")
    got = table.sum_encoded(table.compress(df, "x", ["i"], cfg=CFG)).first()
    assert got.n == 20_000 and got.total == df.select(F.sum(F.col("x").cast("decimal(20,2)"))).first()[0]


def test_folding_gives_what_decoding_gives(odd):
    frame = table.compress(odd, "x", ["i"], cfg=CFG, exact_cuts=True)
    for part in (frame, frame.where("n_exc = 0"), frame.where("n_exc > 0"), frame.where("vec < 0")):
        folded, touched, plain = table.aggregate(part, scale=0).first(), table.aggregate(part, touch_only=True).first(), table.aggregate(part).first()
        for got in (folded, touched):
            assert (got.n, repr(got.low), repr(got.high)) == (plain.n, repr(plain.low), repr(plain.high))
        assert (folded.total is None and plain.total is None) or folded.total == pytest.approx(plain.total, rel=1e-12, nan_ok=True)


def brute_sum(values):
    from decimal import localcontext

    with localcontext() as context:
        context.prec = 1200
        return sum((table.decimal_of(v) for v in values if v is not None and math.isfinite(v)), table.Decimal(0))


@pytest.mark.parametrize("scheme", ["ADAPT", "FRB", "CASC"])
def test_sums_beyond_64_bits_and_of_odd_values(spark, scheme):
    """Against Decimal, value by value: large, tiny and special values, nulls, repeated past the range of a long."""
    for values in (
        [1e17 + 16 * i for i in range(4096)], [-(2.0**62) - 1024 * i for i in range(5000)], [None, float("nan"), float("inf"), float("-inf"), -0.0, 0.25, 1e300, -1e300, 5e-324, 1 / 3],
        [None] * 3, [], [round(i * 0.01, 2) for i in range(3000)] + [float("nan")],
    ):
        df = spark.createDataFrame(list(enumerate(values)), "i long, x double").repartition(3)
        frame = table.compress(df, "x", ["i"], cfg=CFG, scheme=scheme)
        got, want = table.sum_encoded(frame).first(), brute_sum(values)
        assert table.Decimal(got.digits) == want and got.n == sum(v is not None for v in values) and got.not_finite == sum(v is not None and not math.isfinite(v) for v in values)
        assert got.total is None if abs(want) >= 10**36 else got.total == want.quantize(table.Decimal("0.01"), "ROUND_HALF_UP")
        real = [v for v in values if v is not None]
        sums, raw = table.aggregate(frame).first(), df.agg(F.count("x").alias("n"), F.min("x").alias("low"), F.max("x").alias("high")).first()
        assert (sums.n, repr(sums.low), repr(sums.high)) == (raw.n, repr(raw.low), repr(raw.high))
        exact = None if any(not math.isfinite(v * 100) for v in real) else sum(int(np.rint(v * 100)) for v in real)
        assert sums.scaled == (None if exact is None or abs(exact) >= 10**38 else exact)


def test_session_settings_stay(spark, odd):
    from vecfloat import scratch

    key = "spark.sql.execution.arrow.maxBytesPerBatch"
    spark.conf.unset(key)
    with scratch.arrow_batch_bytes(spark, 999):
        assert spark.conf.get(key) == "999"
    assert scratch.own_batch_bytes(spark) is None
    spark.conf.set(key, "1234567")
    scratch.bound_batches(spark, 99)
    table.compress(odd, "x", ["i"], cfg=CFG, exact_cuts=True).count()
    assert spark.conf.get(key) == "1234567"
    with scratch.arrow_batch_bytes(spark, 999):
        assert spark.conf.get(key) == "999"
    assert spark.conf.get(key) == "1234567"
    spark.conf.unset(key)


def test_written_tables_are_deleted_but_the_result(spark):
    import os

    from vecfloat import scratch

    made = []

    def make():
        made.append(scratch.written(spark.range(3).toDF("a"), "settled-test"))
        return made[0].where("a > 0")

    out = scratch.settled(spark, make, "settled-test")
    assert sorted(r.a for r in out.collect()) == [1, 2]
    assert not os.path.exists(made[0]._written_at.removeprefix("file://")) and os.path.exists(out._written_at.removeprefix("file://"))


def test_data_source_on_odd_columns(spark, odd):
    path = shared_path(spark, "source-odd")
    table.write(table.compress(odd, "x", ["i"], cfg=CFG, exact_cuts=True), path, "a")
    datasource.register(spark)
    read = lambda p, c: spark.read.format("vecfloat").option("path", p).option("column", c).load()
    got, want = (df.orderBy("rg", "vec", "pos").collect() for df in (read(path, "a"), table.decompress(table.read(spark, path, "a"))))
    assert repr(got) == repr(want) and sum(r.x is None for r in got) == 1
    assert read(path, "absent").count() == 0 and read(path + "-absent", "a").where("x > 1").count() == 0
    with pytest.raises(Exception, match="Arrow cannot open|which goes through Spark"):
        read("viewfs://nowhere/a", "a").count()


def test_data_source_pushes_ranges_and_agrees(spark):
    df = spark.createDataFrame([(i, i / 8) for i in range(30_000)], "i long, x double")
    path = shared_path(spark, "source-test")
    table.write(table.compress(df, "x", ["i"], cfg=CFG, exact_cuts=True), path, "a")
    datasource.register(spark)
    got = spark.read.format("vecfloat").option("path", path).option("column", "a").load().where("x >= 100 and x < 101")
    assert got.count() == 8
    assert table.read(spark, path, "a").count() == 30 and table.read(spark, path, "b").count() == 0


def test_expressions_agree_with_the_kernel(spark, odd):
    got = odd.where("x is not null").select("x", dec_expr.succeeds(F.col("x"), 14, 12).alias("ok"), dec_expr.encoded(F.col("x"), 14, 12).alias("d")).collect()
    from vecfloat.kernels.decimal import to_integers

    x = np.array([r.x for r in got])
    d, ok = to_integers(x, np.array(14), np.array(12))
    assert [r.ok for r in got] == ok.tolist()
    assert all(r.d == v for r, v, o in zip(got, d.tolist(), ok.tolist(), strict=True) if o)


def test_bits_round_trip(spark, odd):
    got = odd.select("x", bits.bits_double(bits.double_bits("x")).alias("y")).collect()
    assert all((r.x is None and r.y is None) or r.x == r.y or r.x != r.x for r in got)


def test_codec_is_transparent(spark, odd):
    a, b = through_codec(odd, CFG), odd
    assert a.schema == b.schema and a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()


def test_global_index_of_series(spark):
    """A series that holds most rows, a null one, and ties across partitions."""
    df = spark.createDataFrame([("hot" if i % 10 else f"s{i % 30}" if i % 20 else None, i) for i in range(5000)], "s string, i long").repartition(9)
    rows = global_index(df, ["i"], "s").collect()
    for name in {r.s for r in rows}:
        mine = sorted((r.i, r.idx) for r in rows if r.s == name)
        assert [idx for _, idx in mine] == list(range(len(mine)))


def test_baselines_over_spark(spark, odd):
    got = {r.codec: r for r in baselines.roundtrip(odd, "x", list(baselines.CODECS), ["i"], CFG).collect()}
    assert len(got) == len(baselines.CODECS) and all(r.mismatches == 0 and r.n == 12_007 for r in got.values())
