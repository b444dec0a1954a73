"""Sizes of all codecs on all columns, and 32-bit values."""

from __future__ import annotations

import math
from functools import reduce

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from vecfloat import baselines
from vecfloat.columns import ALL, COLUMNS
from vecfloat.config import TEST_CONFIG as CFG
from vecfloat.operators import analysis, table
from vecfloat.operators.layout import same_order, source, table_rows
from vecfloat.queries import duck
from vecfloat.queries.profile import _lead, _trail

QUERIES: dict = {}
ORACLE_SQL: dict = {}


def _measured(spark: SparkSession, sf_dir: str, names: list[str], codecs: list[str]) -> DataFrame:
    """name, codec, n, bits: every row-group of the columns under the codecs, summed; one sort for the columns of a table."""
    parts = []
    for columns in same_order([COLUMNS[n] for n in names]):
        got = baselines.measure_columns(table_rows(spark, sf_dir, columns), [f"v_{c.name}" for c in columns], codecs, list(columns[0].keys), CFG)
        parts.append(got.groupBy(F.substring("name", 3, 100).alias("name"), "codec").agg(F.sum("n").alias("n"), F.sum("bits").alias("bits")))
    return reduce(DataFrame.unionByName, parts)


def _total(codec: str):
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        return _measured(spark, sf_dir, ALL, [codec]).drop("codec")

    return query


def _union(sql, names=ALL) -> str:
    """``sql(name)`` gives n and bits of a column."""
    return " UNION ALL ".join(f"SELECT '{n}' AS name, sum(n)::BIGINT AS n, sum(bits)::BIGINT AS bits FROM ({sql(n)})" for n in names)


def _reference(name: str) -> str:
    """CTE w(rg, idx, j, u): each value's reference and its XOR with it."""
    return f"""{duck.numbered(COLUMNS[name], CFG)},
b AS (SELECT rg, idx, {duck.bits('x')} AS b FROM v),
l AS (SELECT rg, idx, b, lag(b) OVER (PARTITION BY rg ORDER BY idx) AS before, lag(idx) OVER (PARTITION BY rg, b & 16383 ORDER BY idx) AS j, lag(b) OVER (PARTITION BY rg, b & 16383 ORDER BY idx) AS bj FROM b),
r AS (SELECT *, j IS NOT NULL AND idx - j <= 127 AND (b = bj OR ({_trail('xor(b, coalesce(bj, 0))')}) > 13) AS near FROM l),
w AS (SELECT rg, idx, before IS NULL AS first, CASE WHEN near THEN j ELSE idx - 1 END AS j, xor(b, coalesce(CASE WHEN near THEN bj ELSE before END, 0)) AS u FROM r)"""


def _previous(name: str) -> str:
    """CTE w(rg, idx, first, u): each value's XOR with the one before."""
    return f"""{duck.numbered(COLUMNS[name], CFG)},
b AS (SELECT rg, idx, {duck.bits('x')} AS b FROM v),
w AS (SELECT rg, idx, lag(b) OVER (PARTITION BY rg ORDER BY idx) IS NULL AS first, xor(b, coalesce(lag(b) OVER (PARTITION BY rg ORDER BY idx), 0)) AS u FROM b)"""


def _class(lead: str) -> str:
    return "CASE " + " ".join(f"WHEN {lead} >= {c} THEN {c}" for c in (24, 22, 20, 18, 16, 12, 8)) + " ELSE 0 END"


def _classed_bits(w: str, least: int, index: int) -> str:
    """Sizes of the four modes, from CTEs that end in w; ``index``: bits of a reference."""
    return f"""WITH {w},
k AS (SELECT rg, idx, first, u, {_class(f"({_lead('u')})")} AS c, ({_trail('u')}) AS t FROM w),
m AS (SELECT *, CASE WHEN first THEN 'first' WHEN u = 0 THEN 'equal' WHEN t > {least} THEN 'inner' ELSE 'plain' END AS kind FROM k),
p AS (SELECT *, lag(kind) OVER (PARTITION BY rg ORDER BY idx) = 'plain' AND lag(c) OVER (PARTITION BY rg ORDER BY idx) = c AS same FROM m)
SELECT 1 AS n, CASE kind WHEN 'first' THEN 64 WHEN 'equal' THEN 2 + {index} WHEN 'inner' THEN 11 + {index} + 64 - c - t ELSE CASE WHEN same THEN 2 ELSE 5 END + 64 - c END AS bits FROM p"""


def _window_bits(name: str, source: str | None = None) -> str:
    """A fold over each row-group: the window stays until a value does not fit it. ``source``: CTEs that end in w(rg, idx, first, u), if not the column's own."""
    fits = "x.low >= a.low AND x.high >= a.high"
    return f"""WITH {source or _previous(name)},
s AS (SELECT rg, count(*) AS n, list({{'zero': u = 0, 'low': least(31, {_lead('u')})::INTEGER, 'high': ({_trail('u')})::INTEGER, 'bits': 0::BIGINT}} ORDER BY idx) FILTER (NOT first) AS s FROM w GROUP BY rg),
f AS (SELECT rg, n, list_reduce(s, lambda a, x: {{'zero': false, 'low': CASE WHEN x.zero OR ({fits}) THEN a.low ELSE x.low END, 'high': CASE WHEN x.zero OR ({fits}) THEN a.high ELSE x.high END,
  'bits': a.bits + CASE WHEN x.zero THEN 1 WHEN {fits} THEN 66 - a.low - a.high ELSE 77 - x.low - x.high END}}, {{'zero': false, 'low': 65::INTEGER, 'high': 65::INTEGER, 'bits': 64::BIGINT}}) AS f FROM s)
SELECT rg, n, coalesce(f.bits, 64) AS bits FROM f"""


def _erased_bits(name: str) -> str:
    """Low bits that the visible decimals make redundant are zeroed where that can be undone; then as above, with the flags before each value."""
    powers = "[" + ", ".join(f"1e{q}" for q in range(16)) + "]"
    kept = [math.ceil(q * math.log2(10)) for q in range(16)]
    visible = "CASE " + " ".join(f"WHEN round_even(x * 1e{q}, 0) / 1e{q} = x THEN {q}" for q in range(16)) + " END"
    erased = f"""{duck.numbered(COLUMNS[name], CFG)},
q AS (SELECT rg, idx, x, {duck.bits('x')} AS b, {visible} AS q FROM v),
d AS (SELECT *, greatest(0, least(52, 52 - (((b >> 52) & 2047) - 1023) - list_extract({kept}, coalesce(q, 0) + 1))) AS cut, ceil(log10(greatest(abs(x), 1e-300))) + coalesce(q, 0) AS digits, list_extract({powers}, coalesce(q, 0) + 1) AS p FROM q),
z AS (SELECT *, b - (b & ((1::BIGINT << cut::INTEGER) - 1)) AS zb FROM d),
r AS (SELECT *, zb::BIT::DOUBLE AS zx FROM z),
k AS (SELECT *, CASE WHEN zx < 0 THEN -1 ELSE 1 END * ((floor(abs(zx) * p) + 1) / p) AS back FROM r),
o AS (SELECT rg, idx, b, zb, CASE WHEN coalesce(q >= 0 AND digits <= 15 AND cut > 0 AND zb <> b AND {duck.bits('back')} = b, false) THEN q END AS q FROM k),
t AS (SELECT *, CASE WHEN q IS NULL THEN b ELSE zb END AS y, last_value(q IGNORE NULLS) OVER (PARTITION BY rg ORDER BY idx ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS known FROM o),
w AS (SELECT rg, idx, CASE WHEN q IS NULL THEN 2 WHEN q = known THEN 1 ELSE 6 END AS flags, lag(y) OVER (PARTITION BY rg ORDER BY idx) IS NULL AS first, xor(y, coalesce(lag(y) OVER (PARTITION BY rg ORDER BY idx), 0)) AS u FROM t)"""
    return f"SELECT n, a.bits + b.bits AS bits FROM ({_window_bits(name, erased)}) a JOIN (WITH {erased} SELECT rg, sum(flags) AS bits FROM w GROUP BY rg) b USING (rg)"


_P22 = "[" + ", ".join(f"1e{i}" for i in range(23)) + "]"
_I22 = "[" + ", ".join(f"1e-{i}" for i in range(23)) + "]"


def _digits_bits(name: str) -> str:
    return f"""WITH {duck.numbered(COLUMNS[name], CFG)},
t AS (SELECT vec, idx, q, try_cast(round_even(x * list_extract({_P22}, q + 1), 0) AS BIGINT) AS d, x FROM v, (SELECT range AS q FROM range(23))),
k AS (SELECT vec, idx, min(q) FILTER (abs(d) < 2147483648 AND d::DOUBLE * list_extract({_I22}, q + 1) = x) AS q FROM t GROUP BY vec, idx),
j AS (SELECT k.vec, k.idx, k.q, t.d FROM k LEFT JOIN t ON t.idx = k.idx AND t.q = k.q),
e AS (SELECT vec, count(*) AS n, count(q) AS good, {duck.bit_length('coalesce(max(d) - min(d), 0)')} AS w, {duck.bit_length('coalesce(max(q), 0)')} AS we FROM j GROUP BY vec)
SELECT n, n * (w + we) + 80 * (n - good) AS bits FROM e"""


#: Bits of each codec as SQL; those of the block codec have none.
_SIZES = {
    "RAW": lambda n: f"SELECT 1 AS n, 64 AS bits FROM {COLUMNS[n].duck}",
    "XPREV": _window_bits,
    "XFLAG": lambda n: _classed_bits(_previous(n), 6, 0),
    "XWIN": lambda n: _classed_bits(_reference(n), 13, 7),
    "XBYTE": lambda n: f"WITH {_reference(n)} SELECT 1 AS n, CASE WHEN first THEN 64 WHEN u = 0 THEN 16 ELSE 16 + 8 * ((64 - ({_lead('u')}) - ({_trail('u')}) + 7) // 8) END AS bits FROM w",
    "DECV": _digits_bits,
    "ADAPT": lambda n: duck.adaptive_bits(COLUMNS[n], CFG),
    "CASC": lambda n: f"SELECT n, bits FROM ({duck.cascades(COLUMNS[n], CFG)}) WHERE chosen = 1",
    "XERASE": _erased_bits,
    "RAWFOR": lambda n: f"WITH {duck.numbered(COLUMNS[n], CFG)}, g AS (SELECT rg, count(*) AS n, max({duck.bits('x')}) AS hi, min({duck.bits('x')}) AS lo FROM v GROUP BY rg) SELECT n, n * ({duck.bit_length('(hi::HUGEINT - lo::HUGEINT)')}) AS bits FROM g",
}

for _codec in baselines.CODECS:
    if _codec != "FRB":
        QUERIES[f"ratio_{_codec.lower()}"] = _total(_codec)
    if _codec in _SIZES:
        ORACLE_SQL[f"ratio_{_codec.lower()}"] = _union(_SIZES[_codec])


def xwin_reference(spark: SparkSession, sf_dir: str) -> DataFrame:
    """rg, near, before, equal: how many values find a reference by their low bits, take the one before, or are equal to theirs."""
    from vecfloat.baselines.xor import references
    from vecfloat.kernels.ieee import bits_of

    def fn(rg: int, vectors: list) -> list[tuple]:
        b = bits_of(np.concatenate(vectors))
        ref = references(b)[1:]
        at = np.arange(1, len(b))
        return [(rg, int((ref < at - 1).sum()), int((ref == at - 1).sum()), int((b[1:] == b[ref]).sum()))]

    c = COLUMNS["value"]
    rows = source(spark, sf_dir, c).selectExpr(*c.keys, f"{c.expr} as x")
    return analysis.per_group(rows, "x", list(c.keys), CFG, "rg long, near long, before long, equal long", fn)


QUERIES["ratio_xwin_reference"] = xwin_reference
ORACLE_SQL["ratio_xwin_reference"] = f"WITH {_reference('value')} SELECT rg, count(*) FILTER (j < idx - 1) AS near, count(*) FILTER (j = idx - 1) AS before, count(*) FILTER (u = 0) AS equal FROM w WHERE NOT first GROUP BY rg"


def parquet_codec_sizes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """name, codec, bytes of every column in plain Parquet pages under each general-purpose codec of the file format."""
    from vecfloat import workloads
    from vecfloat.scratch import shared_path

    out = []
    for name in ALL:
        rows = source(spark, sf_dir, COLUMNS[name]).selectExpr(f"{COLUMNS[name].expr} as x")
        out += [(name, codec, size) for codec, size in sorted(workloads.parquet_sizes(rows, shared_path(spark, "codecs")).items())]
    return spark.createDataFrame(out, "name string, codec string, bytes long")


QUERIES["parquet_codec_sizes"] = parquet_codec_sizes


def baseline_roundtrip(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every codec decoded again on every column: values that differ in a bit."""
    parts = []
    for columns in same_order([COLUMNS[n] for n in ALL]):
        got = baselines.roundtrip_columns(table_rows(spark, sf_dir, columns), [f"v_{c.name}" for c in columns], list(baselines.CODECS), list(columns[0].keys), CFG)
        parts.append(got.withColumn("name", F.substring("name", 3, 100)))
    return reduce(DataFrame.unionByName, parts)


QUERIES["baseline_roundtrip"] = baseline_roundtrip
ORACLE_SQL["baseline_roundtrip"] = " UNION ALL ".join(
    f"SELECT codec, n, 0::BIGINT AS mismatches, '{n}' AS name FROM (SELECT count(*) AS n FROM {COLUMNS[n].duck}), (SELECT unnest({list(baselines.CODECS)}) AS codec)" for n in ALL
)


def baseline_bytes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """codec, n, cents, least, most of balances written as each codec's own bytes and read back from them."""
    rows = spark.read.parquet(f"{sf_dir}/customer.parquet").selectExpr("c_custkey", "c_acctbal as x")
    frames = [baselines.encoded(rows, "x", codec, ["c_custkey"], CFG) for codec in baselines.CODECS]
    back = baselines.decoded(reduce(DataFrame.unionByName, frames), CFG)
    return back.groupBy("codec").agg(F.count(F.lit(1)).alias("n"), F.sum(F.round(F.col("x") * 100).cast("bigint")).alias("cents"), F.min("x").alias("least"), F.max("x").alias("most"))


QUERIES["baseline_bytes"] = baseline_bytes
ORACLE_SQL["baseline_bytes"] = " UNION ALL ".join(
    f"SELECT '{c}' AS codec, count(*) AS n, sum(cast(round(c_acctbal * 100) AS BIGINT))::BIGINT AS cents, min(c_acctbal) AS least, max(c_acctbal) AS most FROM customer" for c in baselines.CODECS
)

_SERIES = "name in (" + ", ".join(f"'{n}'" for n in ALL if COLUMNS[n].series) + ")"
#: Of the codecs compared, those whose sizes SQL states too.
STATED = [c for c in baselines.COMPARED if c in _SIZES]


def _report(sizes: DataFrame) -> DataFrame:
    """Millibits a value, and the compression ratio in thousandths (64 bits over what a value takes); 0 bits have no ratio."""
    return sizes.select("name", "codec", "n", "bits", F.expr("bits * 1000 div n").alias("millibits"), F.expr("if(bits > 0, 64000 * n div bits, null)").alias("ratio"))


def _averages(sizes: DataFrame) -> DataFrame:
    one = sizes.withColumn("millibits", F.expr("bits * 1000 div n"))
    kinds = one.withColumn("kind", F.explode(F.array(F.lit("all"), F.when(F.expr(_SERIES), "series").otherwise("others"))))
    return kinds.groupBy("codec", "kind").agg(F.expr("sum(millibits) div count(*)").alias("millibits"), F.count(F.lit(1)).alias("columns"))


def _wins(sizes: DataFrame) -> DataFrame:
    one = sizes.withColumn("millibits", F.expr("bits * 1000 div n"))
    ours = one.where("codec = 'ADAPT'").select("name", F.col("bits").alias("ours"), F.col("millibits").alias("our_millibits"))
    both = one.where("codec <> 'ADAPT'").join(F.broadcast(ours), "name")  # a row for each column
    return both.groupBy("codec").agg(
        F.count_if(F.col("ours") < F.col("bits")).alias("wins"), F.count_if(F.col("ours") == F.col("bits")).alias("ties"), F.count_if(F.col("ours") > F.col("bits")).alias("losses"),
        F.expr("1000 - sum(our_millibits) * 1000 div sum(millibits)").alias("reduction"),
    )


def ratio_report(spark: SparkSession, sf_dir: str) -> DataFrame:
    """name, codec, n, bits, millibits a value, ratio: the nine codecs on all columns."""
    return _report(_measured(spark, sf_dir, ALL, baselines.COMPARED))


def ratio_averages(spark: SparkSession, sf_dir: str) -> DataFrame:
    """codec, kind (series, others, all), millibits a value averaged over columns, for the nine codecs."""
    return _averages(_measured(spark, sf_dir, ALL, baselines.COMPARED))


def ratio_wins(spark: SparkSession, sf_dir: str) -> DataFrame:
    """codec, wins, ties, losses of the adaptive codec against it, and its mean size reduction in thousandths."""
    return _wins(_measured(spark, sf_dir, ALL, baselines.COMPARED))


def ratio_report_stated(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``ratio_report`` of the codecs whose sizes SQL states."""
    return _report(_measured(spark, sf_dir, ALL, STATED))


def ratio_averages_stated(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _averages(_measured(spark, sf_dir, ALL, STATED))


def ratio_wins_stated(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _wins(_measured(spark, sf_dir, ALL, STATED))


for _q in (ratio_report, ratio_averages, ratio_wins, ratio_report_stated, ratio_averages_stated, ratio_wins_stated):
    QUERIES[_q.__name__] = _q

_STATED_SQL = "WITH sizes AS (" + " UNION ALL ".join(f"SELECT name, '{c}' AS codec, n, bits, bits * 1000 // n AS millibits FROM ({ORACLE_SQL[f'ratio_{c.lower()}']})" for c in STATED) + ")"
ORACLE_SQL["ratio_report_stated"] = f"{_STATED_SQL} SELECT *, CASE WHEN bits > 0 THEN 64000 * n // bits END AS ratio FROM sizes"
ORACLE_SQL["ratio_averages_stated"] = f"""{_STATED_SQL} SELECT codec, kind, sum(millibits)::BIGINT // count(*) AS millibits, count(*) AS columns
FROM (SELECT *, unnest(['all', CASE WHEN {_SERIES} THEN 'series' ELSE 'others' END]) AS kind FROM sizes) GROUP BY codec, kind"""
ORACLE_SQL["ratio_wins_stated"] = f"""{_STATED_SQL} SELECT s.codec, count(*) FILTER (o.bits < s.bits) AS wins, count(*) FILTER (o.bits = s.bits) AS ties, count(*) FILTER (o.bits > s.bits) AS losses,
1000 - sum(o.millibits)::BIGINT * 1000 // sum(s.millibits)::BIGINT AS reduction FROM sizes s JOIN sizes o ON o.name = s.name AND o.codec = 'ADAPT' WHERE s.codec <> 'ADAPT' GROUP BY s.codec"""


# 32-bit values
def _embeddings(spark: SparkSession, sf_dir: str) -> DataFrame:
    return source(spark, sf_dir, COLUMNS["widened"])


def _f32(where: str = "") -> str:
    return f"""v AS (SELECT idx, idx // {CFG.vector} AS vec, idx // {CFG.rg_values} AS rg, x FROM (
  SELECT row_number() OVER (ORDER BY vec_id, pos) - 1 AS idx, x FROM (SELECT vec_id, label, generate_subscripts(embedding, 1) AS pos, unnest(embedding) AS x FROM embeddings) {where})),
sized AS (SELECT *, count(*) OVER (PARTITION BY vec) AS n, idx - min(idx) OVER (PARTITION BY vec) AS pos FROM v),
groups AS (SELECT rg, count(DISTINCT vec) AS nv, min(vec) AS v0 FROM v GROUP BY rg),
s1 AS (SELECT rg, vec, x FROM sized JOIN groups USING (rg) WHERE {duck.picked("(vec - v0)", "nv", CFG.l1_vectors)} AND {duck.picked("pos", "n", CFG.l1_values)})"""


_BITS32 = "(x::FLOAT::BIT::INTEGER::BIGINT & 4294967295)"
QUERIES["f32_frb_embeddings"] = lambda spark, sf_dir: analysis.front_bits(_embeddings(spark, sf_dir), "x", ["vec_id", "pos"], CFG, 32)
ORACLE_SQL["f32_frb_embeddings"] = f"WITH {duck.front_bits(None, CFG, 32, _BITS32, _f32())} SELECT rg, cut, dict_bits::BIGINT AS dict_bits, n, exc, (n * (cut + dict_bits) + 32 * exc)::BIGINT AS bits FROM fitted"

QUERIES["f32_choice_embeddings"] = lambda spark, sf_dir: analysis.choices(_embeddings(spark, sf_dir), "x", ["vec_id", "pos"], CFG)
ORACLE_SQL["f32_choice_embeddings"] = f"""WITH {duck.front_bits(None, CFG, 32, _BITS32, _f32())}, {duck.PAIRS},
c1 AS (SELECT rg, vec, e, f, n, n * w + 48 * (n - good) AS cost FROM (
  SELECT rg, vec, e, f, count(*) AS n, count(*) FILTER (ok) AS good, {duck.bit_length("coalesce((max(d) FILTER (ok))::HUGEINT - (min(d) FILTER (ok))::HUGEINT, 0)")} AS w
  FROM (SELECT rg, vec, e, f, d, coalesce(({duck.decode('d', 'e', 'f')})::FLOAT = x, false) AS ok FROM (SELECT rg, vec, e, f, x, {duck.encode('x::DOUBLE', 'e', 'f')} AS d FROM s1, pairs)) GROUP BY rg, vec, e, f)),
best AS (SELECT rg, vec, min(cost) AS cost, any_value(n) AS n FROM c1 GROUP BY rg, vec),
est AS (SELECT rg, sum(cost)::BIGINT AS sample_bits, sum(n)::BIGINT AS sample_size FROM best GROUP BY rg)
SELECT rg, sample_bits, sample_size, CASE WHEN total < sample_bits THEN 'FRB' ELSE 'DEC' END AS scheme FROM est JOIN params USING (rg)"""
QUERIES["f32_roundtrip_embeddings"] = lambda spark, sf_dir: table.mismatches(_embeddings(spark, sf_dir), "x", CFG, "ADAPT", ["vec_id", "pos"]).agg(F.sum("n").alias("n"), F.sum("mismatches").alias("mismatches"))
ORACLE_SQL["f32_roundtrip_embeddings"] = "SELECT sum(len(embedding))::BIGINT AS n, 0::BIGINT AS mismatches FROM embeddings"


def _f32_sizes(spark: SparkSession, sf_dir: str, codecs: list[str]) -> DataFrame:
    """label, codec, n, bits: each label's weights as a sequence of their own, and all of them together (label "all")."""
    rows = _embeddings(spark, sf_dir).withColumn("label", F.col("label").cast("string"))
    each = baselines.measure_columns(rows, ["x"], codecs, ["vec_id", "pos"], CFG, "label").withColumnRenamed("series", "label").drop("name")
    whole = baselines.measure_columns(rows, ["x"], codecs, ["vec_id", "pos"], CFG).withColumn("label", F.lit("all")).drop("name")
    return each.unionByName(whole).groupBy("label", "codec").agg(F.sum("n").alias("n"), F.sum("bits").alias("bits"))


def f32_report(spark: SparkSession, sf_dir: str) -> DataFrame:
    """label, codec, n, bits, millibits a value, ratio in thousandths (32 bits over what a value takes): six codecs in their 32-bit forms, and plain values."""
    return _f32_sizes(spark, sf_dir, baselines.COMPARED32).select("label", "codec", "n", "bits", F.expr("bits * 1000 div n").alias("millibits"), F.expr("32000 * n div bits").alias("ratio"))


def f32_report_stated(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same for the codecs whose sizes SQL states."""
    return _f32_sizes(spark, sf_dir, ["XFLAG", "XBYTE", "RAW"])


def f32_baselines_roundtrip(spark: SparkSession, sf_dir: str) -> DataFrame:
    """label, codec, n, mismatches: the six codecs decoded again in their 32-bit forms."""
    rows = _embeddings(spark, sf_dir).withColumn("label", F.col("label").cast("string"))
    return baselines.roundtrip_columns(rows, ["x"], baselines.COMPARED32, ["vec_id", "pos"], CFG, "label").select(F.col("series").alias("label"), "codec", "n", "mismatches")


def _lead32(u: str) -> str:
    return f"CASE WHEN {u} = 0 THEN 32 ELSE 32 - length(bin({u})) END"


_BY_LABEL = f"""e AS (SELECT vec_id, label::VARCHAR AS label, generate_subscripts(embedding, 1) AS pos, (unnest(embedding))::FLOAT::BIT::INTEGER::BIGINT & 4294967295 AS b FROM embeddings),
q AS (SELECT label, row_number() OVER (PARTITION BY label ORDER BY vec_id, pos) - 1 AS idx, b FROM e UNION ALL SELECT 'all', row_number() OVER (ORDER BY vec_id, pos) - 1, b FROM e),
b AS (SELECT label, idx, idx // {CFG.rg_values} AS rg, b FROM q),
l AS (SELECT label, rg, idx, b, lag(b) OVER (PARTITION BY label, rg ORDER BY idx) AS before, lag(idx) OVER (PARTITION BY label, rg, b & 8191 ORDER BY idx) AS j, lag(b) OVER (PARTITION BY label, rg, b & 8191 ORDER BY idx) AS bj FROM b),
r AS (SELECT *, j IS NOT NULL AND idx - j <= 127 AND (b = bj OR ({_trail('xor(b, coalesce(bj, 0))')}) > 12) AS near FROM l),
w AS (SELECT label, rg, idx, before IS NULL AS first, xor(b, coalesce(CASE WHEN near THEN bj ELSE before END, 0)) AS u, xor(b, coalesce(before, 0)) AS p FROM r),
k AS (SELECT *, {_class(f"({_lead32('p')})")} AS c, ({_trail('p')}) AS t FROM w),
m AS (SELECT *, CASE WHEN first THEN 'first' WHEN p = 0 THEN 'equal' WHEN t > 5 THEN 'inner' ELSE 'plain' END AS kind FROM k),
s AS (SELECT *, lag(kind) OVER (PARTITION BY label, rg ORDER BY idx) = 'plain' AND lag(c) OVER (PARTITION BY label, rg ORDER BY idx) = c AS same FROM m)"""
QUERIES |= {"f32_report": f32_report, "f32_report_stated": f32_report_stated, "f32_baselines_roundtrip": f32_baselines_roundtrip}
ORACLE_SQL["f32_report_stated"] = f"""WITH {_BY_LABEL}
SELECT label, 'RAW' AS codec, count(*) AS n, 32 * count(*) AS bits FROM s GROUP BY label
UNION ALL SELECT label, 'XBYTE', count(*), sum(CASE WHEN first THEN 32 WHEN u = 0 THEN 16 ELSE 16 + 8 * ((32 - ({_lead32('u')}) - ({_trail('u')}) + 7) // 8) END)::BIGINT FROM s GROUP BY label
UNION ALL SELECT label, 'XFLAG', count(*), sum(CASE kind WHEN 'first' THEN 32 WHEN 'equal' THEN 2 WHEN 'inner' THEN 10 + 32 - c - t ELSE CASE WHEN same THEN 2 ELSE 5 END + 32 - c END)::BIGINT FROM s GROUP BY label"""
ORACLE_SQL["f32_baselines_roundtrip"] = f"SELECT label::VARCHAR AS label, unnest({baselines.COMPARED32}) AS codec, sum(len(embedding))::BIGINT AS n, 0::BIGINT AS mismatches FROM embeddings GROUP BY label"


def _dec32(name: str, arith: str):
    """The best pair of every vector of a column as floats, and the ratio it gives; ``arith``: doubles or floats throughout."""
    from dataclasses import replace

    c, single = COLUMNS[name], arith == "float"
    cfg = replace(CFG, arith32="float", max_e=10) if single else CFG

    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        rows = source(spark, sf_dir, c).selectExpr(*c.keys, f"cast({c.expr} as float) as x")
        return analysis.brute_force(rows, "x", list(c.keys), cfg)

    if single:
        p, i = ("[" + ", ".join(f"1e{s}{k}::FLOAT" for k in range(11)) + "]" for s in ("", "-"))
        up, down = (lambda k: f"list_extract({p}, {k} + 1)"), (lambda k: f"list_extract({i}, {k} + 1)")
        pairs = "pairs AS (SELECT a.range AS e, b.range AS f FROM range(11) a, range(11) b WHERE b.range <= a.range)"
        enc = f"try_cast(trunc((((x * {up('e')})::FLOAT * {down('f')})::FLOAT + 12582912::FLOAT)::FLOAT - 12582912::FLOAT) AS BIGINT)"
        dec = f"((d::FLOAT * {up('f')})::FLOAT * {down('e')})::FLOAT"
    else:
        pairs, enc, dec = duck.PAIRS, duck.encode("x::DOUBLE", "e", "f"), f"({duck.decode('d', 'e', 'f')})::FLOAT"
    sql = f"""WITH v AS (SELECT idx, idx // {CFG.vector} AS vec, x FROM (SELECT row_number() OVER (ORDER BY {", ".join(c.order)}) - 1 AS idx, ({c.expr})::FLOAT AS x FROM {c.duck})), {pairs},
c AS (SELECT vec, e, f, n, w, n - good AS exc, n * w + 48 * (n - good) AS cost FROM (
  SELECT vec, e, f, count(*) AS n, count(*) FILTER (ok) AS good, {duck.bit_length("coalesce((max(d) FILTER (ok))::HUGEINT - (min(d) FILTER (ok))::HUGEINT, 0)")} AS w
  FROM (SELECT vec, e, f, d, coalesce({dec} = x, false) AS ok FROM (SELECT vec, e, f, x, {enc} AS d FROM v, pairs)) GROUP BY vec, e, f))
SELECT vec, e, f, w::BIGINT AS width, exc, cost::BIGINT AS bits FROM (SELECT *, row_number() OVER (PARTITION BY vec ORDER BY cost, e DESC, f DESC) AS r FROM c) WHERE r = 1"""
    return query, sql


for _n in ("c_acctbal", "retailprice", "value"):
    QUERIES[f"f32_dec_{_n}"], ORACLE_SQL[f"f32_dec_{_n}"] = _dec32(_n, "double")
    QUERIES[f"f32_dec_single_{_n}"], ORACLE_SQL[f"f32_dec_single_{_n}"] = _dec32(_n, "float")


_SINGLES = ("c_acctbal", "retailprice", "value", "discount", "tax")


def f32_dec_report(spark: SparkSession, sf_dir: str) -> DataFrame:
    """name, n, bits32, bits64, ratio32, ratio64: decimals as floats and as doubles take the same bits, so the ratio halves (thousandths)."""
    parts = []
    for name in _SINGLES:
        c = COLUMNS[name]
        rows = source(spark, sf_dir, c)
        sides = [analysis.brute_force(rows.selectExpr(*c.keys, f"cast({c.expr} as {t}) as x"), "x", list(c.keys), CFG).agg(F.sum("bits").alias(k)) for t, k in (("float", "bits32"), ("double", "bits64"))]
        one = rows.agg(F.count(F.lit(1)).alias("n")).crossJoin(sides[0]).crossJoin(sides[1])  # one row each
        parts.append(one.select(F.lit(name).alias("name"), "n", "bits32", "bits64", F.expr("32000 * n div bits32").alias("ratio32"), F.expr("64000 * n div bits64").alias("ratio64")))
    return reduce(DataFrame.unionByName, parts)


def _doubles_sql(name: str) -> str:
    return f"SELECT sum(cost) AS bits FROM (WITH {duck.numbered(COLUMNS[name], CFG)}, {duck.PAIRS}, {duck.pair_costs('c', '(SELECT vec, x, e, f FROM v, pairs)', 'vec')} SELECT vec, min(cost) AS cost FROM c GROUP BY vec)"


QUERIES["f32_dec_report"] = f32_dec_report
ORACLE_SQL["f32_dec_report"] = "SELECT *, 32000 * n // bits32 AS ratio32, 64000 * n // bits64 AS ratio64 FROM (" + " UNION ALL ".join(
    f"SELECT '{n}' AS name, (SELECT count(*) FROM {COLUMNS[n].duck}) AS n, (SELECT sum(bits)::BIGINT FROM ({_dec32(n, 'double')[1]})) AS bits32, (SELECT bits::BIGINT FROM ({_doubles_sql(n)})) AS bits64" for n in _SINGLES
) + ")"


# order, and values that were multiplied
_ORDERS = {"keys": "l_orderkey, l_linenumber, l_partkey, l_suppkey, x", "value": "x", "spread": "(l_orderkey * 7919 + l_partkey * 104729 + l_suppkey * 31 + l_linenumber) % 1000003, l_orderkey, l_linenumber, l_partkey, l_suppkey, x"}


def order_sorted_vs_shuffled(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bits of the adaptive codec on prices in the order of keys, by value, and in an order spread by arithmetic on the keys."""
    rows = spark.read.parquet(f"{sf_dir}/lineitem.parquet").select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", F.col("l_extendedprice").alias("x"))
    spread = F.expr(_ORDERS["spread"].split(",")[0])
    keys = ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "x"]
    orders = {"keys": keys, "value": ["x"], "spread": ["s", *keys]}
    parts = [analysis.scheme_bits(rows.withColumn("s", spread), "x", o, CFG, "ADAPT").agg(F.sum("n").alias("n"), F.sum("bits").alias("bits")).withColumn("ordered_by", F.lit(k)) for k, o in orders.items()]
    return reduce(DataFrame.unionByName, parts)


def poi_degrees(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Angles in radians, and multiplied back to degrees: bits of the adaptive codec on each."""
    rows = spark.read.parquet(f"{sf_dir}/events.parquet").selectExpr("ts", "radians(value) as r", "round(radians(value) * 57.29577951308232D * 100) / 100 as d")
    parts = [analysis.scheme_bits(rows.select("ts", F.col(c).alias("x")), "x", ["ts"], CFG, "ADAPT").agg(F.sum("n").alias("n"), F.sum("bits").alias("bits")).withColumn("unit", F.lit(u)) for c, u in (("r", "radians"), ("d", "degrees"))]
    return reduce(DataFrame.unionByName, parts)


def _sequence(order: str, expr: str, relation: str) -> str:
    return f"v AS (SELECT idx, idx // {CFG.vector} AS vec, idx // {CFG.rg_values} AS rg, x FROM (SELECT row_number() OVER (ORDER BY {order}) - 1 AS idx, {expr} AS x FROM {relation}))"


QUERIES |= {"order_sorted_vs_shuffled": order_sorted_vs_shuffled, "poi_degrees": poi_degrees}
ORACLE_SQL["order_sorted_vs_shuffled"] = " UNION ALL ".join(
    f"SELECT '{k}' AS ordered_by, sum(n)::BIGINT AS n, sum(bits)::BIGINT AS bits FROM ({duck.adaptive_bits(None, CFG, _sequence(o, 'x', '(SELECT *, l_extendedprice AS x FROM lineitem)'))})" for k, o in _ORDERS.items()
)
ORACLE_SQL["poi_degrees"] = " UNION ALL ".join(
    f"SELECT '{u}' AS unit, sum(n)::BIGINT AS n, sum(bits)::BIGINT AS bits FROM ({duck.adaptive_bits(None, CFG, _sequence('ts', e, 'events'))})"
    for u, e in (("radians", "radians(value)"), ("degrees", "round(radians(value) * 57.29577951308232::DOUBLE * 100) / 100"))
)
