"""Streams, sources, sinks and user functions."""

from __future__ import annotations

from dataclasses import replace
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from vecfloat.columns import COLUMNS
from vecfloat.config import TEST_CONFIG as CFG
from vecfloat.functions import bits, udfs
from vecfloat.kernels import intcodecs
from vecfloat.operators import analysis, table
from vecfloat.plans.through import through_codec
from vecfloat.queries import duck
from vecfloat.queries.surround import cents
from vecfloat.scratch import shared_path
from vecfloat.sources import datasource
from vecfloat.streaming import ingest

QUERIES: dict = {}
ORACLE_SQL: dict = {}


def _cents() -> Column:
    return F.sum(F.round(F.col("value") * 100).cast("bigint")).cast("bigint").alias("cents")


def _events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ingest.file_stream(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", "3 days")


def stream_tumbling(spark: SparkSession, sf_dir: str) -> DataFrame:
    got = _events(spark, sf_dir).groupBy(F.window("ts", "6 hours"), "event_type").agg(F.count(F.lit(1)).alias("n"), _cents())
    return ingest.run_available(got, "complete").select(F.col("window.start").cast("timestamp_ntz").alias("start"), "event_type", "n", "cents")


def stream_sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    got = _events(spark, sf_dir).groupBy(F.window("ts", "2 hours", "1 hour")).agg(F.count(F.lit(1)).alias("n"), F.max("value").alias("most"))
    return ingest.run_available(got, "complete").select(F.col("window.start").cast("timestamp_ntz").alias("start"), "n", "most")


def stream_session(spark: SparkSession, sf_dir: str) -> DataFrame:
    got = _events(spark, sf_dir).groupBy(F.session_window("ts", "30 minutes"), "user_id").agg(F.count(F.lit(1)).alias("n"))
    return ingest.run_available(got, "complete").select("user_id", F.col("session_window.start").cast("timestamp_ntz").alias("start"), F.col("session_window.end").cast("timestamp_ntz").alias("end"), "n")


_BLOCK, _LATE_BLOCKS, _BLOCKS = 5, 2, 8  # days in an arrival; arrivals that slow events come later by; arrivals of a month


def stream_watermark_late(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events that arrive in files of five days, every 13th two files late: late, n, first_id, last_id.

    The watermark is three hours behind the newest event, and Spark drops as late what is behind the
    watermark that held one file ago. A de-duplication by event under it keeps the rows in time (late
    false); what is missing of all arrivals was late and is routed apart (late true).
    """
    events = spark.read.parquet(f"{sf_dir}/events.parquet").select("event_id", F.col("ts").cast("timestamp").alias("ts"))
    block = F.floor(F.datediff("ts", F.lit("2024-01-01")) / _BLOCK) + F.when(F.col("event_id") % 13 == 0, _LATE_BLOCKS).otherwise(0)
    path = shared_path(spark, "arrivals")
    for i in range(_BLOCKS):  # the replay: files in the order they arrive
        events.where(block == i).coalesce(1).write.parquet(f"{path}/{i:05d}")
    stream = spark.readStream.schema(events.schema).option("recursiveFileLookup", "true").option("maxFilesPerTrigger", 1).parquet(path)
    in_time = ingest.run_available(stream.withWatermark("ts", "3 hours").dropDuplicatesWithinWatermark(["event_id"]))
    late = events.join(in_time.select("event_id"), "event_id", "left_anti")
    ids = [F.count(F.lit(1)).alias("n"), F.min("event_id").alias("first_id"), F.max("event_id").alias("last_id")]
    return reduce(DataFrame.unionByName, [rows.agg(*ids).withColumn("late", F.lit(flag)) for rows, flag in ((in_time, False), (late, True))])


def stream_static_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    customers = spark.read.parquet(f"{sf_dir}/customer.parquet").select("c_custkey", "c_mktsegment")
    got = _events(spark, sf_dir).join(customers, F.col("user_id") == F.col("c_custkey")).groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("n"), _cents())
    return ingest.run_available(got, "complete")


def stream_stream_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each purchase with the clicks of its user in the ten minutes before."""
    clicks = _events(spark, sf_dir).where("event_type = 'click'").select(F.col("user_id").alias("u"), F.col("ts").alias("click_ts"), F.col("event_id").alias("click_id"))
    buys = _events(spark, sf_dir).where("event_type = 'purchase'").select("user_id", "ts", "event_id")
    near = (F.col("u") == F.col("user_id")) & (F.col("click_ts") <= F.col("ts")) & (F.col("click_ts") >= F.col("ts") - F.expr("INTERVAL 10 MINUTES"))
    return ingest.run_available(buys.join(clicks, near).select("event_id", "click_id"))


def stream_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two copies of the stream, de-duplicated by id within the watermark."""
    twice = _events(spark, sf_dir).withColumn("copy", F.explode(F.array(F.lit(1), F.lit(2)))).dropDuplicatesWithinWatermark(["event_id"])
    return ingest.run_available(twice.select("event_id", "value"))


def _compressed_stream(spark: SparkSession, events: DataFrame) -> DataFrame:
    """event_type, ts, value through the stateful stream and back; a last value of another series, a month later, flushes the short vectors."""
    end = events.agg((F.max("ts") + F.expr("INTERVAL 40 DAYS")).alias("ts")).select(F.lit("~end").alias("event_type"), "ts", F.lit(0.0).alias("value"))
    path = shared_path(spark, "arrivals")
    events.coalesce(1).write.parquet(f"{path}/a")
    end.coalesce(1).write.parquet(f"{path}/b")
    stream = spark.readStream.schema(events.schema).option("recursiveFileLookup", "true").option("maxFilesPerTrigger", 1).parquet(path)
    vectors = ingest.run_available(ingest.compress_stream(stream, "event_type", "ts", "value", CFG))
    return ingest.decompress_stream(vectors).where("series <> '~end'")


def stream_compress_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    events = spark.read.parquet(f"{sf_dir}/events.parquet").select("event_type", F.col("ts").cast("timestamp").alias("ts"), "value")
    values = _compressed_stream(spark, events)
    return values.groupBy("series").agg(F.count(F.lit(1)).alias("n"), F.sum(F.round(F.col("x") * 100).cast("bigint")).alias("cents"), F.min("x").alias("least"), F.max("x").alias("most"))


def stream_compress_nulls(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same with nulls and NaN among the values: both come back as what they were, in their places."""
    odd = F.expr("case event_id % 5 when 0 then null when 1 then cast('NaN' as double) else value end")
    events = spark.read.parquet(f"{sf_dir}/events.parquet").select("event_type", F.col("ts").cast("timestamp").alias("ts"), odd.alias("value"))
    values = _compressed_stream(spark, events).withColumn("real", F.when(~F.isnan("x"), F.col("x")))
    return values.groupBy("series").agg(
        F.count(F.lit(1)).alias("n"), F.count_if(F.col("x").isNull()).alias("nulls"), F.count_if(F.isnan("x")).alias("nans"), F.sum(F.round(F.col("real") * 100).cast("bigint")).alias("cents"),
        F.sum(F.when(F.col("x").isNull(), F.col("rg") * CFG.rg_values + F.col("vec") * CFG.vector + F.col("pos"))).cast("bigint").alias("places"),
    )


for _q in (stream_tumbling, stream_sliding, stream_session, stream_watermark_late, stream_static_join, stream_stream_join, stream_dedup, stream_compress_events, stream_compress_nulls):
    QUERIES[_q.__name__] = _q

ORACLE_SQL |= {
    "stream_tumbling": f"SELECT time_bucket(INTERVAL 6 HOURS, ts) AS start, event_type, count(*) AS n, {cents('value')} AS cents FROM events GROUP BY 1, 2",
    "stream_sliding": "SELECT start, count(*) AS n, max(value) AS most FROM (SELECT value, unnest([time_bucket(INTERVAL 1 HOUR, ts), time_bucket(INTERVAL 1 HOUR, ts) - INTERVAL 1 HOUR]) AS start FROM events) GROUP BY start",
    "stream_session": """SELECT user_id, min(ts) AS start, max(ts) + INTERVAL 30 MINUTES AS "end", count(*) AS n FROM (
SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts) AS session FROM (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 30 MINUTES THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, session""",
    "stream_watermark_late": f"""WITH e AS (SELECT event_id, ts, date_diff('day', DATE '2024-01-01', ts::DATE) // {_BLOCK} AS block, event_id % 13 = 0 AS slow FROM events),
m AS (SELECT block, max(date_trunc('milliseconds', max(ts) FILTER (NOT slow))) OVER (ORDER BY block) - INTERVAL 3 HOURS AS mark FROM e GROUP BY block)
SELECT flag AS late, count(*) FILTER (late = flag) AS n, min(event_id) FILTER (late = flag) AS first_id, max(event_id) FILTER (late = flag) AS last_id
FROM (SELECT event_id, slow AND ts <= mark AS late FROM e JOIN m USING (block)), (SELECT unnest([true, false]) AS flag) GROUP BY flag""",
    "stream_static_join": f"SELECT c_mktsegment, count(*) AS n, {cents('value')} AS cents FROM events JOIN customer ON user_id = c_custkey GROUP BY c_mktsegment",
    "stream_stream_join": "SELECT b.event_id, a.event_id AS click_id FROM events a JOIN events b ON a.user_id = b.user_id AND a.ts <= b.ts AND a.ts >= b.ts - INTERVAL 10 MINUTES WHERE a.event_type = 'click' AND b.event_type = 'purchase'",
    "stream_dedup": "SELECT event_id, value FROM events",
    "stream_compress_nulls": """SELECT event_type AS series, count(*) AS n, count(*) FILTER (event_id % 5 = 0) AS nulls, count(*) FILTER (event_id % 5 = 1) AS nans,
sum(cast(round(value * 100) AS BIGINT)) FILTER (event_id % 5 > 1)::BIGINT AS cents, sum(place) FILTER (event_id % 5 = 0)::BIGINT AS places FROM (SELECT *, row_number() OVER (PARTITION BY event_type ORDER BY ts) - 1 AS place FROM events) GROUP BY event_type""",
    "stream_compress_events": f"SELECT event_type AS series, count(*) AS n, {cents('value')} AS cents, min(value) AS least, max(value) AS most FROM events GROUP BY event_type",
}


def _text_format(kind: str):
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        rows = through_codec(spark.read.parquet(f"{sf_dir}/events.parquet"), CFG).select("event_id", "event_type", "value")
        path = shared_path(spark, f"as-{kind}")
        writer, reader = rows.write, spark.read.schema(rows.schema)
        if kind == "csv":
            writer, reader = writer.option("header", True), reader.option("header", True)
        writer.format(kind).save(path)
        return reader.format(kind).load(path)

    return query


for _kind in ("parquet", "csv", "json", "orc"):
    _key = "scan_parquet" if _kind == "parquet" else f"scan_{_kind}_roundtrip"
    QUERIES[_key] = _text_format(_kind)
    ORACLE_SQL[_key] = "SELECT event_id, event_type, value FROM events"


def _compressed(spark: SparkSession, sf_dir: str, names: tuple[str, ...], ordered: bool = False) -> str:
    path = shared_path(spark, "table")
    for name in names:
        c = COLUMNS[name]
        rows = spark.read.parquet(f"{sf_dir}/{c.table}.parquet").selectExpr(f"{c.expr} as x")
        table.write(table.compress(rows, "x", ["x"] if ordered else None, cfg=CFG), path, name)
    return path


def scan_datasource(spark: SparkSession, sf_dir: str) -> DataFrame:
    datasource.register(spark)
    path = _compressed(spark, sf_dir, ("value",))
    got = spark.read.format("vecfloat").option("path", path).option("column", "value").load()
    return got.agg(F.count(F.lit(1)).alias("n"), F.sum(F.round(F.col("x") * 100).cast("bigint")).alias("cents"))


def scan_datasource_pushed(spark: SparkSession, sf_dir: str) -> DataFrame:
    datasource.register(spark)
    path = _compressed(spark, sf_dir, ("price",), ordered=True)
    got = spark.read.format("vecfloat").option("path", path).option("column", "price").load().where("x > 100000 and x <= 102000")
    return got.agg(F.count(F.lit(1)).alias("n"), F.sum(F.round(F.col("x") * 100).cast("bigint")).alias("cents"))


def scan_datasource_nulls(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A column with nulls and NaN through the source: n, nulls, nans, cents, and the places of the nulls summed; a column that is not there has no rows."""
    datasource.register(spark)
    path = shared_path(spark, "table")
    rows = spark.read.parquet(f"{sf_dir}/orders.parquet").selectExpr("o_orderkey", "case o_orderkey % 5 when 0 then null when 1 then cast('NaN' as double) else o_totalprice end as x")
    table.write(table.compress(rows, "x", ["o_orderkey"], cfg=CFG, exact_cuts=True), path, "odd")
    got = spark.read.format("vecfloat").option("path", path).option("column", "odd").load()
    none = spark.read.format("vecfloat").option("path", path).option("column", "absent").load()
    place = F.col("rg") * CFG.rg_values + F.col("vec") * CFG.vector + F.col("pos")
    return got.unionByName(none).agg(
        F.count(F.lit(1)).alias("n"), F.count_if(F.col("x").isNull()).alias("nulls"), F.count_if(F.isnan("x")).alias("nans"),
        F.sum(F.when(~F.isnan("x"), F.round(F.col("x") * 100).cast("bigint"))).alias("cents"), F.sum(F.when(F.col("x").isNull(), place)).cast("bigint").alias("places"),
    )


def sink_partitioned(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Three columns in one compressed table; one of them read back, the others' partitions pruned."""
    path = _compressed(spark, sf_dir, ("discount", "tax", "quantity"))
    return table.aggregate(table.read(spark, path, "tax")).select("n", F.col("scaled").cast("bigint").alias("cents"))


def udf_bits(spark: SparkSession, sf_dir: str) -> DataFrame:
    bits.register(spark)
    spark.read.parquet(f"{sf_dir}/events.parquet").createOrReplaceTempView("bits_events")
    return spark.sql("SELECT event_id, double_bits(value) AS b, bits_double(double_bits(value)) AS x FROM bits_events")


def udf_encode(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/events.parquet").select("event_id", udfs.encode_decimal("value").alias("d"))


def sqludf_encode(spark: SparkSession, sf_dir: str) -> DataFrame:
    bits.register(spark)
    spark.read.parquet(f"{sf_dir}/orders.parquet").createOrReplaceTempView("bits_orders")
    return spark.sql("SELECT o_orderkey, dec_encode(o_totalprice, 14, 12) AS d, dec_ok(o_totalprice, 14, 12) AS ok FROM bits_orders")


def udaf_encode_vector(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each event type's values as one payload, decoded by the table function in a lateral join."""
    udfs.register(spark)
    packed = spark.read.parquet(f"{sf_dir}/events.parquet").groupBy("event_type").agg(udfs.encode_vector("value").alias("payload"))
    packed.createOrReplaceTempView("packed_events")
    return spark.sql("SELECT event_type, count(*) AS n, sum(cast(round(value * 100) AS BIGINT)) AS cents FROM packed_events, LATERAL decode_vector(payload) GROUP BY event_type")


def udtf_decode(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Values and places of one payload for each nation's suppliers."""
    udfs.register(spark)
    packed = spark.read.parquet(f"{sf_dir}/supplier.parquet").groupBy("s_nationkey").agg(udfs.encode_vector("s_acctbal").alias("payload"))
    packed.createOrReplaceTempView("packed_supplier")
    return spark.sql("SELECT s_nationkey, cast(count(*) AS BIGINT) AS n, min(value) AS least, max(value) AS most, max(pos) AS last_pos FROM packed_supplier, LATERAL decode_vector(payload) GROUP BY s_nationkey")


def udf_apply_in_arrow(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Per user, the width of frame of reference of its values in cents."""

    def width(key: tuple, t: pa.Table) -> pa.Table:
        d = np.rint(t.column("value").to_numpy() * 100).astype(np.int64)
        base, w, _ = intcodecs.ffor(d[None])
        return pa.table({"user_id": [key[0].as_py()], "base": base, "width": w})

    return spark.read.parquet(f"{sf_dir}/events.parquet").groupBy("user_id").applyInArrow(width, "user_id long, base long, width long")


def join_lateral_udtf(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each day's values as one payload, joined laterally with the table function: places of values above 99 in payloads that hold one."""
    events = spark.read.parquet(f"{sf_dir}/events.parquet").select(F.datediff("ts", F.lit("2024-01-01")).cast("bigint").alias("day"), "value")
    chosen = events.where("value > 99").select("day").distinct()
    days = events.join(chosen, "day", "left_semi").groupBy("day").agg(udfs.encode_vector("value").alias("payload"))
    both = days.lateralJoin(udfs.decode_vector(F.col("payload").outer()))
    return both.groupBy("day").agg(F.count(F.lit(1)).alias("n"), F.count_if(F.col("value") > 99).alias("above"), F.sum(F.round(F.col("value") * 100).cast("bigint")).alias("cents"))


_SEQUENCE = replace(COLUMNS["value"], order=("ts", "event_id"), ties=())
_SPREAD = 11400714819323198485  # odd, so that the low bits of its multiples take all values


def fusion_widths(spark: SparkSession, sf_dir: str) -> DataFrame:
    """w, vectors, n, width (summed), digits, differ: event values in hundredths, spread over w bits from 0 to 52, packed by vectors and unpacked fused and in two passes.

    ``digits`` is the sum of what was unpacked, as text; ``differ`` counts what either way did not give back.
    """

    def fn(rg: int, vectors: list[np.ndarray]) -> list[tuple]:
        out = []
        for size in sorted({len(v) for v in vectors}):
            cents = np.rint(np.stack([v for v in vectors if len(v) == size]) * 100).astype(np.int64).view(np.uint64) * np.uint64(_SPREAD)
            for w in range(53):
                x = (cents & np.uint64((1 << w) - 1)).view(np.int64) + 7
                base, width, raw = intcodecs.ffor(x)
                for k in np.unique(width):
                    at = np.flatnonzero(width == k)
                    a, b = (intcodecs.unffor([raw[i] for i in at], size, int(k), base[at], fused) for fused in (True, False))
                    differ = (a != b).sum(axis=1) + (a != x[at]).sum(axis=1)
                    out += [(w, size, int(k), t, d) for t, d in zip(a.sum(axis=1).tolist(), differ.tolist(), strict=True)]
        return out

    rows = spark.read.parquet(f"{sf_dir}/{_SEQUENCE.table}.parquet").selectExpr(*_SEQUENCE.order, f"{_SEQUENCE.expr} as x")
    got = analysis.per_group(rows, "x", list(_SEQUENCE.order), CFG, "w long, n long, width long, total long, differ long", fn)
    return got.groupBy("w").agg(
        F.count(F.lit(1)).alias("vectors"), F.sum("n").alias("n"), F.sum("width").alias("width"), F.sum(F.col("total").cast("decimal(38,0)")).cast("string").alias("digits"), F.sum("differ").alias("differ")
    )


for _q in (scan_datasource, scan_datasource_pushed, scan_datasource_nulls, sink_partitioned, udf_bits, udf_encode, sqludf_encode, udaf_encode_vector, udtf_decode, udf_apply_in_arrow, join_lateral_udtf, fusion_widths):
    QUERIES[_q.__name__] = _q

_PER_TYPE = f"SELECT event_type, count(*) AS n, {cents('value')} AS cents FROM events GROUP BY event_type"
ORACLE_SQL |= {
    "scan_datasource": f"SELECT count(*) AS n, {cents('value')} AS cents FROM events",
    "scan_datasource_pushed": f"SELECT count(*) AS n, {cents('l_extendedprice')} AS cents FROM lineitem WHERE l_extendedprice > 100000 AND l_extendedprice <= 102000",
    "scan_datasource_nulls": """SELECT count(*) AS n, count(*) FILTER (o_orderkey % 5 = 0) AS nulls, count(*) FILTER (o_orderkey % 5 = 1) AS nans,
sum(cast(round(o_totalprice * 100) AS BIGINT)) FILTER (o_orderkey % 5 > 1)::BIGINT AS cents, sum(place) FILTER (o_orderkey % 5 = 0)::BIGINT AS places
FROM (SELECT *, row_number() OVER (ORDER BY o_orderkey) - 1 AS place FROM orders)""",
    "sink_partitioned": f"SELECT count(*) AS n, {cents('l_tax')} AS cents FROM lineitem",
    "udf_bits": "SELECT event_id, value::BIT::BIGINT AS b, value AS x FROM events",
    "udf_encode": "SELECT event_id, cast(round(value * 100) AS BIGINT) AS d FROM events",
    "sqludf_encode": "SELECT o_orderkey, try_cast(o_totalprice * 1e14 * 1e-12 + 6755399441055744e0 - 6755399441055744e0 AS BIGINT) AS d, try_cast(o_totalprice * 1e14 * 1e-12 + 6755399441055744e0 - 6755399441055744e0 AS BIGINT)::DOUBLE * 1e12 * 1e-14 = o_totalprice AS ok FROM orders",
    "udaf_encode_vector": _PER_TYPE,
    "join_lateral_udtf": f"SELECT date_diff('day', DATE '2024-01-01', ts::DATE) AS day, count(*) AS n, count(*) FILTER (value > 99) AS above, {cents('value')} AS cents FROM events GROUP BY 1 HAVING max(value) > 99",
    "udtf_decode": "SELECT s_nationkey, count(*) AS n, min(s_acctbal) AS least, max(s_acctbal) AS most, (count(*) - 1)::INTEGER AS last_pos FROM supplier GROUP BY s_nationkey",
    "udf_apply_in_arrow": "SELECT user_id, lo AS base, (CASE WHEN hi = lo THEN 0 ELSE length(bin(hi - lo)) END)::BIGINT AS width FROM (SELECT user_id, min(cast(round(value * 100) AS BIGINT)) AS lo, max(cast(round(value * 100) AS BIGINT)) AS hi FROM events GROUP BY user_id)",
    "fusion_widths": f"""WITH {duck.numbered(_SEQUENCE, CFG)},
x AS (SELECT w, vec, ((cast(round_even(x * 100, 0) AS HUGEINT) * {_SPREAD}) & ((1::HUGEINT << w) - 1))::BIGINT + 7 AS x FROM v, (SELECT range AS w FROM range(53))),
s AS (SELECT w, vec, count(*) AS n, max(x) - min(x) AS span, sum(x::HUGEINT) AS total FROM x GROUP BY w, vec)
SELECT w, count(*) AS vectors, sum(n)::BIGINT AS n, sum({duck.bit_length('span')})::BIGINT AS width, sum(total)::VARCHAR AS digits, 0::BIGINT AS differ FROM s GROUP BY w""",
}
