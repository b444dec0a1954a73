"""Column statistics and encode success."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from vecfloat.columns import ALL, COLUMNS, PLAIN
from vecfloat.config import TEST_CONFIG as CFG
from vecfloat.operators import analysis, profile
from vecfloat.operators.layout import numbered, same_order, source, table_rows
from vecfloat.queries import duck

QUERIES: dict = {}
ORACLE_SQL: dict = {}

_Q = "CASE " + " ".join(f"WHEN round_even(x * 1e{q}, 0) / 1e{q} = x THEN {q}" for q in range(22)) + " END"


def _add(key: str, name: str, fn, sql: str) -> None:
    QUERIES[key] = lambda spark, sf_dir: fn(numbered(spark, sf_dir, COLUMNS[name], CFG))
    ORACLE_SQL[key] = f"WITH {duck.numbered(COLUMNS[name], CFG)} {sql}"


def _lead(u: str) -> str:
    return f"CASE WHEN {u} < 0 THEN 0 WHEN {u} = 0 THEN 64 ELSE 64 - length(bin({u})) END"


def _trail(u: str) -> str:
    return f"CASE WHEN {u} = 0 THEN 64 WHEN {u} = -9223372036854775808 THEN 63 ELSE bit_count(({u} & -{u}) - 1) END"


_OK = f"coalesce({duck.decode(duck.encode('x', 'e', '0'), 'e', '0')} = x, false)"

for _n in ("value", "price", "quantity"):
    _add(f"profile_nonunique_{_n}", _n, profile.non_unique, "SELECT vec, count(*) AS n, count(*) - count(DISTINCT x) AS non_unique FROM v GROUP BY vec")
    _add(
        f"profile_magnitude_{_n}", _n, profile.magnitudes,
        "SELECT vec, count(*) AS n, sum(c)::BIGINT AS value_sum, sum(c * c)::BIGINT AS value_sq FROM (SELECT vec, cast(round(x * 100) AS BIGINT) AS c FROM v) GROUP BY vec",
    )
for _n in ("value", "totalprice", "angle"):
    _add(
        f"profile_exponent_{_n}", _n, profile.exponents,
        f"SELECT vec, count(*) AS n, sum(e)::BIGINT AS exponent_sum, sum(e * e)::BIGINT AS exponent_sq, min(e) AS least, max(e) AS most FROM (SELECT vec, ({duck.bits('x')} >> 52) & 2047 AS e FROM v) GROUP BY vec",
    )
    _add(
        f"profile_xor_zeros_{_n}", _n, profile.xor_zeros,
        f"SELECT vec, count(*) AS pairs, sum({_lead('u')})::BIGINT AS leading, sum({_trail('u')})::BIGINT AS trailing FROM (SELECT vec, xor(b, lag(b) OVER (PARTITION BY vec ORDER BY idx)) AS u FROM (SELECT vec, idx, {duck.bits('x')} AS b FROM v)) WHERE u IS NOT NULL GROUP BY vec",
    )
for _n in (*PLAIN, "revenue"):
    _add(
        f"visible_precision_{_n}", _n, profile.visible_precision,
        f"SELECT vec, count(*) AS n, min(q)::BIGINT AS least, max(q)::BIGINT AS most, sum(q)::BIGINT AS decimals_sum, sum(q * q)::BIGINT AS decimals_sq FROM (SELECT vec, {_Q} AS q FROM v) GROUP BY vec",
    )
for _n in ("value", "totalprice", "c_acctbal", "revenue"):
    _add(
        f"success_visible_{_n}", _n, profile.success_visible,
        f"SELECT vec, count(*) AS n, count(*) FILTER (coalesce({_OK}, false)) AS ok FROM (SELECT vec, x, {_Q} AS e FROM v) GROUP BY vec",
    )
    _add(f"success_best_e_dataset_{_n}", _n, profile.success_by_exponent, f"SELECT e, count(*) AS n, count(*) FILTER ({_OK}) AS ok FROM (SELECT range AS e, x FROM v, range(22)) GROUP BY e")
    _add(
        f"success_best_e_vector_{_n}", _n, profile.success_best_vector,
        f"SELECT vec, e, n, ok FROM (SELECT *, row_number() OVER (PARTITION BY vec ORDER BY ok DESC, e DESC) AS r FROM (SELECT vec, e, count(*) AS n, count(*) FILTER ({_OK}) AS ok FROM (SELECT vec, range AS e, x FROM v, range(22)) GROUP BY vec, e)) WHERE r = 1",
    )


# the profile of all columns as one table
def _std(n: str, total: str, squares: str) -> str:
    """Thousandths of the standard deviation within a vector, from whole numbers; one rounding of a square root and a division in either engine."""
    return f"floor(1000 * sqrt(cast({n} * {squares} - {total} * {total} AS DOUBLE)) / {n})"


#: Metric -> SQL over one row for each vector, the same for both engines; averages over values or vectors in thousandths.
_METRICS = {
    "C2 decimals, most": "cast(max(decimals_most) AS BIGINT)",
    "C3 decimals, least": "cast(min(decimals_least) AS BIGINT)",
    "C4 decimals, mean": "cast(floor(1000 * sum(decimals_sum) / sum(decimals_n)) AS BIGINT)",
    "C5 decimals, deviation in a vector": f"cast(floor(sum({_std('decimals_n', 'decimals_sum', 'decimals_sq')}) / count(*)) AS BIGINT)",
    "C6 values not unique in their vector": "cast(floor(1000 * sum(non_unique) / sum(n)) AS BIGINT)",
    "C7 value, mean in hundredths": "cast(floor(sum(value_sum) / sum(n)) AS BIGINT)",
    "C8 value, deviation in a vector, in hundredths": "cast(floor(sum(floor(sqrt(cast(n AS DOUBLE) * cast(value_sq AS DOUBLE) - cast(value_sum AS DOUBLE) * cast(value_sum AS DOUBLE)) / n)) / count(*)) AS BIGINT)",
    "C9 exponent, mean": "cast(floor(1000 * sum(exponent_sum) / sum(n)) AS BIGINT)",
    "C10 exponent, deviation in a vector": f"cast(floor(sum({_std('n', 'exponent_sum', 'exponent_sq')}) / count(*)) AS BIGINT)",
    "C11 success, visible decimals as exponent": "cast(floor(1000 * sum(ok_visible) / sum(n)) AS BIGINT)",
    "C13 success, best exponent of the vector": "cast(floor(1000 * sum(ok_best) / sum(n)) AS BIGINT)",
    "C14 leading zeros after XOR": "cast(floor(1000 * sum(lead_zeros) / sum(pairs)) AS BIGINT)",
    "C15 trailing zeros after XOR": "cast(floor(1000 * sum(trail_zeros) / sum(pairs)) AS BIGINT)",
}


def _vectors(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One row for each vector of every column, from one pass a table."""
    parts = []
    for columns in same_order([COLUMNS[n] for n in ALL]):
        got = analysis.profiles(table_rows(spark, sf_dir, columns), [f"v_{c.name}" for c in columns], list(columns[0].keys), CFG)
        parts.append(got.withColumn("name", F.substring("name", 3, 100)))
    return reduce(DataFrame.unionByName, parts).withColumn("ok_best", F.array_max("ok_by_exponent"))


def _long(vectors: DataFrame) -> DataFrame:
    wide = vectors.groupBy("name").agg(
        *(F.expr(sql).alias(f"m{i}") for i, sql in enumerate(_METRICS.values())), F.sum("n").alias("n"), *(F.sum(F.col("ok_by_exponent")[e]).alias(f"e{e}") for e in range(22))
    )
    best = F.array_max(F.array(*(F.struct(F.col(f"e{e}").alias("ok"), F.lit(e).alias("e")) for e in range(22))))
    wide = wide.withColumn("best", best)
    cells = [F.struct(F.lit(k).alias("metric"), F.col(f"m{i}").alias("value")) for i, k in enumerate(_METRICS)]
    cells += [F.struct(F.lit("C12 success, best exponent of the column").alias("metric"), F.floor(F.col("best.ok") * 1000 / F.col("n")).alias("value")), F.struct(F.lit("C12 best exponent of the column").alias("metric"), F.col("best.e").cast("bigint").alias("value"))]
    return wide.select("name", F.explode(F.array(*cells)).alias("c")).select("name", "c.metric", "c.value")


def profile_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    """name, metric, value: the statistics of every column; shares and means in thousandths."""
    return _long(_vectors(spark, sf_dir))


_SERIES = "name in (" + ", ".join(f"'{n}'" for n in ALL if COLUMNS[n].series) + ")"


def profile_averages(spark: SparkSession, sf_dir: str) -> DataFrame:
    """metric, kind (series, others, all), value: the same averaged over columns."""
    kinds = profile_table(spark, sf_dir).withColumn("kind", F.explode(F.array(F.lit("all"), F.when(F.expr(_SERIES), "series").otherwise("others"))))
    return kinds.groupBy("metric", "kind").agg(F.floor(F.sum("value") / F.count(F.lit(1))).alias("value"), F.count(F.lit(1)).alias("columns"))


def _vectors_sql(name: str) -> str:
    return f"""(WITH {duck.numbered(COLUMNS[name], CFG)},
q AS (SELECT vec, idx, x, {_Q} AS q, {duck.bits('x')} AS b, cast(round_even(x * 100, 0) AS BIGINT) AS c FROM v),
u AS (SELECT *, xor(b, lag(b) OVER (PARTITION BY vec ORDER BY idx)) AS u, (b >> 52) & 2047 AS k FROM q),
base AS (SELECT vec, count(*) AS n, count(q) AS decimals_n, min(q) AS decimals_least, max(q) AS decimals_most, sum(q) AS decimals_sum, sum(q * q) AS decimals_sq, count(*) - count(DISTINCT b) AS non_unique,
  sum(c) AS value_sum, sum(c::HUGEINT * c) AS value_sq, sum(k) AS exponent_sum, sum(k * k) AS exponent_sq, count(u) AS pairs, sum(CASE WHEN u IS NOT NULL THEN {_lead('u')} END) AS lead_zeros, sum(CASE WHEN u IS NOT NULL THEN {_trail('u')} END) AS trail_zeros FROM u GROUP BY vec),
s AS (SELECT vec, e, count(*) FILTER ({_OK}) AS ok, count(*) FILTER (e = q AND {_OK}) AS ok_q FROM (SELECT vec, x, q, range AS e FROM q, range(22)) GROUP BY vec, e),
t AS (SELECT vec, max(ok) AS ok_best, sum(ok_q) AS ok_visible FROM s GROUP BY vec), d AS (SELECT max({{'ok': ok, 'e': e}}) AS best FROM (SELECT e, sum(ok)::BIGINT AS ok FROM s GROUP BY e))
SELECT '{name}' AS name, base.*, ok_best, ok_visible, best.ok AS best_ok, best.e AS best_e FROM base JOIN t USING (vec), d)"""


_PROFILE_SQL = f"""WITH vectors AS ({" UNION ALL ".join(f"SELECT * FROM {_vectors_sql(n)}" for n in ALL)}),
wide AS (SELECT name, {", ".join(f"{sql} AS m{i}" for i, sql in enumerate(_METRICS.values()))}, cast(floor(1000 * any_value(best_ok) / sum(n)) AS BIGINT) AS c12, any_value(best_e)::BIGINT AS e12 FROM vectors GROUP BY name),
long AS ({" UNION ALL ".join(f"SELECT name, '{k}' AS metric, m{i} AS value FROM wide" for i, k in enumerate(_METRICS))}
UNION ALL SELECT name, 'C12 success, best exponent of the column', c12 FROM wide UNION ALL SELECT name, 'C12 best exponent of the column', e12 FROM wide)"""
QUERIES |= {"profile_table": profile_table, "profile_averages": profile_averages}
ORACLE_SQL["profile_table"] = f"{_PROFILE_SQL} SELECT name, metric, value FROM long"
ORACLE_SQL["profile_averages"] = f"""{_PROFILE_SQL} SELECT metric, kind, floor(sum(value) / count(*))::BIGINT AS value, count(*) AS columns
FROM (SELECT *, unnest(['all', CASE WHEN {_SERIES} THEN 'series' ELSE 'others' END]) AS kind FROM long) GROUP BY metric, kind"""


def _advise(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = None
    for name in (*PLAIN, "revenue"):
        c = COLUMNS[name]
        rows = source(spark, sf_dir, c).selectExpr(f"{c.expr} as x")
        one = profile.advise_decimal(rows, "x").withColumn("name", F.lit(name))
        out = one if out is None else out.unionByName(one)
    return out


QUERIES["advise_decimal"] = _advise
ORACLE_SQL["advise_decimal"] = " UNION ALL ".join(
    f"SELECT '{n}' AS name, count(*) AS n, max(q)::BIGINT AS scale, max(length(cast(floor(abs(x)) AS DECIMAL(38,0))::VARCHAR))::BIGINT AS whole_digits, count(q) AS exact FROM (SELECT x, {_Q} AS q FROM (SELECT {COLUMNS[n].expr} AS x FROM {COLUMNS[n].table}))"
    for n in (*PLAIN, "revenue")
)
