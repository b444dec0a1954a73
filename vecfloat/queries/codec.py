"""The codec methods and measures: what they compute, beside the same in SQL."""

from __future__ import annotations

from dataclasses import replace
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from vecfloat.columns import ALL, COLUMNS, PLAIN
from vecfloat.config import TEST_CONFIG as CFG
from vecfloat.functions import dec_expr
from vecfloat.operators import analysis, table
from vecfloat.operators.layout import numbered, same_order, source, table_rows
from vecfloat.queries import duck
from vecfloat.scratch import shared_path

QUERIES: dict = {}
ORACLE_SQL: dict = {}


def _rows(spark: SparkSession, sf_dir: str, name: str) -> tuple[DataFrame, list[str]]:
    c = COLUMNS[name]
    return source(spark, sf_dir, c).selectExpr(*c.keys, f"{c.expr} as x"), list(c.keys)


def _by_table(spark: SparkSession, sf_dir: str, names, fn, *args) -> DataFrame:
    """``fn(rows, columns, order, CFG, ...)``, whose result names the column, on the columns of each table after one sort."""
    parts = []
    for columns in same_order([COLUMNS[n] for n in names]):
        got = fn(table_rows(spark, sf_dir, columns), [f"v_{c.name}" for c in columns], list(columns[0].keys), *args)
        parts.append(got.withColumn("name", F.substring("name", 3, 100)))
    return reduce(DataFrame.unionByName, parts)


def _by_group(fn, name: str, *args):
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        rows, order = _rows(spark, sf_dir, name)
        return fn(rows, "x", order, CFG, *args)

    return query


def dec_encode_events_value(spark: SparkSession, sf_dir: str) -> DataFrame:
    events = spark.read.parquet(f"{sf_dir}/events.parquet")
    x = F.col("value")
    return events.select("event_id", dec_expr.encoded(x, 14, 12).alias("d"), dec_expr.succeeds(x, 14, 12).alias("ok"))


QUERIES["dec_encode_events_value"] = dec_encode_events_value
ORACLE_SQL["dec_encode_events_value"] = f"SELECT event_id, {duck.encode('value', '14', '12')} AS d, {duck.decode(duck.encode('value', '14', '12'), '14', '12')} = value AS ok FROM events"


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each vector of ``events.value`` under the adaptive codec: pair, width, exceptions, bits."""
    rows, order = _rows(spark, sf_dir, "value")
    return analysis.level2(rows, "x", order, CFG)


def _roundtrip(name: str):
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        rows, order = _rows(spark, sf_dir, name)
        got = table.mismatches(rows, "x", CFG, "ADAPT", order)
        return got.select((F.col("rg") * CFG.rg_vectors + F.col("vec")).alias("vec"), "n", "mismatches")

    return query


for _name in ALL:
    QUERIES[f"dec_roundtrip_{_name}"] = _roundtrip(_name)
    ORACLE_SQL[f"dec_roundtrip_{_name}"] = f"WITH {duck.numbered(COLUMNS[_name], CFG)} SELECT vec, count(*) AS n, 0::BIGINT AS mismatches FROM v GROUP BY vec"


def _fixed_pair(name: str):
    """Exceptions and width of each vector at (14, 12), in expressions alone."""

    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        v = numbered(spark, sf_dir, COLUMNS[name], CFG).withColumn("d", dec_expr.encoded(F.col("x"), 14, 12))
        v = v.withColumn("ok", dec_expr.restored(F.col("x"), dec_expr.decoded(F.col("d"), 14, 12)))
        good = F.when(F.col("ok"), F.col("d"))
        got = v.groupBy("vec").agg(F.count(F.lit(1)).alias("n"), F.count_if(~F.col("ok")).alias("exc"), F.coalesce(F.max(good) - F.min(good), F.lit(0)).alias("span"))
        width = dec_expr.bit_length(F.col("span")).cast("bigint")
        return got.select("vec", "n", "exc", width.alias("width"), (F.col("n") * width + 80 * F.col("exc")).alias("bits"))

    return query


for _name in ("price", "totalprice", "value", "c_acctbal"):
    QUERIES[f"fixed_pair_{_name}"] = _fixed_pair(_name)
    ORACLE_SQL[f"fixed_pair_{_name}"] = (
        f"WITH {duck.numbered(COLUMNS[_name], CFG)}, {duck.pair_costs('c', '(SELECT vec, x, 14 AS e, 12 AS f FROM v)', 'vec')} SELECT vec, n, exc, w::BIGINT AS width, cost::BIGINT AS bits FROM c"
    )


def magic_vs_rint(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Values on which the two roundings differ, by exponent: only products beyond the range of the constant can."""
    v = spark.read.parquet(f"{sf_dir}/events.parquet").select(F.col("value").alias("x"))
    exponents = F.explode(F.array(*[F.lit(e) for e in range(0, 15)])).alias("e")
    pick = F.element_at(F.array(*[dec_expr.power(e) for e in range(0, 15)]), F.col("e") + 1)
    both = v.select("x", exponents).withColumn("y", F.col("x") * pick)
    return both.groupBy(F.col("e").cast("bigint").alias("e")).agg(F.count_if(dec_expr.rounded(F.col("y")) != dec_expr.rounded(F.col("y"), "rint")).alias("differ"))


QUERIES["magic_vs_rint"] = magic_vs_rint
ORACLE_SQL["magic_vs_rint"] = f"""SELECT e, count(*) FILTER (try_cast(y + {duck.K} - {duck.K} AS BIGINT) <> try_cast(round_even(y, 0) AS BIGINT)) AS differ
FROM (SELECT range AS e, value * {duck.power('range')} AS y FROM events, range(15)) GROUP BY e"""


for _name in ("value", "c_acctbal", "s_acctbal", "retailprice"):
    QUERIES[f"bestpair_bruteforce_{_name}"] = _by_group(analysis.brute_force, _name)
    ORACLE_SQL[f"bestpair_bruteforce_{_name}"] = f"""WITH {duck.numbered(COLUMNS[_name], CFG)}, {duck.PAIRS}, {duck.pair_costs('c', '(SELECT vec, x, e, f FROM v, pairs)', 'vec')}
SELECT vec, e, f, w::BIGINT AS width, exc, cost::BIGINT AS bits FROM (SELECT *, row_number() OVER (PARTITION BY vec ORDER BY cost, e DESC, f DESC) AS r FROM c) WHERE r = 1"""


def bestpair_histogram(spark: SparkSession, sf_dir: str) -> DataFrame:
    """name, e, f, vectors: how often each pair is the best of a vector of each column."""
    return _by_table(spark, sf_dir, ALL, analysis.brute_force_by_column, CFG).groupBy("name", "e", "f").agg(F.count(F.lit(1)).alias("vectors"))


QUERIES["bestpair_histogram"] = bestpair_histogram
_BRUTE = """WITH {v}, {pairs}, {costs}
SELECT vec, e, f, w::BIGINT AS width, exc, cost::BIGINT AS bits FROM (SELECT *, row_number() OVER (PARTITION BY vec ORDER BY cost, e DESC, f DESC) AS r FROM c) WHERE r = 1"""
ORACLE_SQL["bestpair_histogram"] = " UNION ALL ".join(
    f"SELECT e, f, count(*) AS vectors, '{n}' AS name FROM ({_BRUTE.format(v=duck.numbered(COLUMNS[n], CFG), pairs=duck.PAIRS, costs=duck.pair_costs('c', '(SELECT vec, x, e, f FROM v, pairs)', 'vec'))}) GROUP BY e, f" for n in ALL
)


def bestpair_search_space(spark: SparkSession, sf_dir: str) -> DataFrame:
    """name, vectors, pairs, top5: how many pairs are the best of some vector, and how many vectors the five most frequent ones serve."""
    counts = bestpair_histogram(spark, sf_dir)
    ranked = counts.withColumn("r", F.expr("row_number() OVER (PARTITION BY name ORDER BY vectors DESC, e DESC, f DESC)"))
    return ranked.groupBy("name").agg(F.sum("vectors").alias("vectors"), F.count(F.lit(1)).alias("pairs"), F.sum(F.when(F.col("r") <= 5, F.col("vectors")).otherwise(0)).alias("top5"))


QUERIES["bestpair_search_space"] = bestpair_search_space
ORACLE_SQL["bestpair_search_space"] = f"""SELECT name, sum(vectors)::BIGINT AS vectors, count(*) AS pairs, sum(vectors) FILTER (r <= 5)::BIGINT AS top5
FROM (SELECT *, row_number() OVER (PARTITION BY name ORDER BY vectors DESC, e DESC, f DESC) AS r FROM ({ORACLE_SQL['bestpair_histogram']})) GROUP BY name"""

for _name in ("value", "totalprice", "price", "revenue", "zero_heavy"):
    QUERIES[f"sampling_level1_{_name}"] = _by_group(analysis.level1, _name)
    ORACLE_SQL[f"sampling_level1_{_name}"] = f"WITH {duck.sampled(COLUMNS[_name], CFG)} SELECT rg, rank, e, f, n FROM cands"
    QUERIES[f"sampling_level2_{_name}"] = _by_group(analysis.level2, _name)
    ORACLE_SQL[f"sampling_level2_{_name}"] = f"WITH {duck.chosen(COLUMNS[_name], CFG)} SELECT vec, e, f, tried, w::BIGINT AS width, exc, bits::BIGINT AS bits FROM final"


def l2_tried(spark: SparkSession, sf_dir: str) -> DataFrame:
    """tried, vectors: how many pairs level 2 tried, over the vectors of all columns."""
    return _by_table(spark, sf_dir, ALL, analysis.level2_by_column, CFG).groupBy("tried").agg(F.count(F.lit(1)).alias("vectors"))


QUERIES["sampling_tried"] = l2_tried
ORACLE_SQL["sampling_tried"] = "SELECT tried, count(*) AS vectors FROM (" + " UNION ALL ".join(f"SELECT tried FROM (WITH {duck.chosen(COLUMNS[n], CFG)} SELECT tried FROM final)" for n in ALL) + ") GROUP BY tried"


def sampling_loss(spark: SparkSession, sf_dir: str) -> DataFrame:
    """name, sampled, brute: bits with sampling and with brute force, over all vectors of every column."""
    sampled = _by_table(spark, sf_dir, ALL, analysis.level2_by_column, CFG).groupBy("name").agg(F.sum("bits").alias("sampled"))
    brute = _by_table(spark, sf_dir, ALL, analysis.brute_force_by_column, CFG).groupBy("name").agg(F.sum("bits").alias("brute"))
    return sampled.join(F.broadcast(brute), "name")  # a row for each column


QUERIES["sampling_loss"] = sampling_loss
ORACLE_SQL["sampling_loss"] = " UNION ALL ".join(
    f"""SELECT '{n}' AS name, (SELECT sum(bits)::BIGINT FROM (WITH {duck.chosen(COLUMNS[n], CFG)} SELECT bits FROM final)) AS sampled,
(SELECT sum(cost)::BIGINT FROM (WITH {duck.numbered(COLUMNS[n], CFG)}, {duck.PAIRS}, {duck.pair_costs('c', '(SELECT vec, x, e, f FROM v, pairs)', 'vec')} SELECT vec, min(cost) AS cost FROM c GROUP BY vec)) AS brute"""
    for n in ALL
)


def adaptive_choice(spark: SparkSession, sf_dir: str) -> DataFrame:
    """name, rg, sample_bits, sample_size, scheme of every column; one sort for the columns of a table."""
    return _by_table(spark, sf_dir, ALL, analysis.choices_by_column, CFG)


QUERIES["adaptive_choice"] = adaptive_choice
ORACLE_SQL["adaptive_choice"] = " UNION ALL ".join(f"SELECT *, '{n}' AS name FROM (WITH {duck.sampled(COLUMNS[n], CFG)} SELECT rg, sample_bits, sample_size, scheme FROM est)" for n in ALL)

for _name in ("angle", "revenue", "charge", "value"):
    QUERIES[f"frb_params_{_name}"] = _by_group(analysis.front_bits, _name)
    ORACLE_SQL[f"frb_params_{_name}"] = f"WITH {duck.front_bits(COLUMNS[_name], CFG)} SELECT rg, cut, dict_bits::BIGINT AS dict_bits, n, exc, (n * (cut + dict_bits) + 32 * exc)::BIGINT AS bits FROM fitted"


_LITERAL = replace(CFG, frb_rule="literal")


def _frb_literal(name: str):
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        rows, order = _rows(spark, sf_dir, name)
        return analysis.front_bits(rows, "x", order, _LITERAL)

    return query


for _name in ("angle", "revenue", "value"):
    QUERIES[f"frb_literal_{_name}"] = _frb_literal(_name)
    ORACLE_SQL[f"frb_literal_{_name}"] = f"WITH {duck.front_bits(COLUMNS[_name], CFG, rule='literal')} SELECT rg, cut, dict_bits::BIGINT AS dict_bits, n, exc, (n * (cut + dict_bits) + 32 * exc)::BIGINT AS bits FROM fitted"


def _scheme_roundtrip(name: str, scheme: str):
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        rows, order = _rows(spark, sf_dir, name)
        return table.mismatches(rows, "x", CFG, scheme, order).agg(F.sum("n").alias("n"), F.sum("mismatches").alias("mismatches"))

    return query


for _scheme, _key in (("FRB", "frb"), ("CASC", "casc"), ("DEC", "decimal")):
    for _name in ("angle", "value", "totalprice", "zero_heavy"):
        QUERIES[f"{_key}_roundtrip_{_name}"] = _scheme_roundtrip(_name, _scheme)
        ORACLE_SQL[f"{_key}_roundtrip_{_name}"] = f"SELECT count(*) AS n, 0::BIGINT AS mismatches FROM {COLUMNS[_name].table}"


def level2_rint(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sampling and encoding with the library's rounding in place of the constant: the same on these values."""
    rows, order = _rows(spark, sf_dir, "value")
    return analysis.level2(rows, "x", order, replace(CFG, rounding="rint"))


QUERIES["sampling_level2_rint_value"] = level2_rint
ORACLE_SQL["sampling_level2_rint_value"] = ORACLE_SQL["sampling_level2_value"].replace(f" + {duck.K} - {duck.K}) AS BIGINT)", ", 0) AS BIGINT)").replace("try_cast(trunc(", "try_cast(round_even(")


def ratio_adaptive(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bits of the adaptive codec, headers left out, by column."""
    return _by_table(spark, sf_dir, ALL, analysis.bits_by_column, CFG, "ADAPT").groupBy("name").agg(F.sum("n").alias("n"), F.sum("bits").alias("bits"))


QUERIES["ratio_adaptive"] = ratio_adaptive
ORACLE_SQL["ratio_adaptive"] = " UNION ALL ".join(f"SELECT '{n}' AS name, sum(n)::BIGINT AS n, sum(bits)::BIGINT AS bits FROM ({duck.adaptive_bits(COLUMNS[n], CFG)})" for n in ALL)


def _ablation(spark: SparkSession, sf_dir: str, cfg, name: str) -> DataFrame:
    """name, n, bits of the decimal codec as it is, and ``name``, its bits without a part."""
    both = [_by_table(spark, sf_dir, ALL, analysis.bits_by_column, c, "DEC").groupBy("name").agg(F.sum("n").alias("n"), F.sum("bits").alias(k)) for c, k in ((CFG, "bits"), (cfg, name))]
    return both[0].join(F.broadcast(both[1].drop("n")), "name")  # a row for each column


def _ablation_sql(cfg, name: str) -> str:
    def bits(n: str, c) -> str:
        return f"(SELECT sum(bits)::BIGINT FROM (WITH {duck.chosen(COLUMNS[n], c)} SELECT bits FROM final))"

    return " UNION ALL ".join(f"SELECT '{n}' AS name, (SELECT count(*) FROM {COLUMNS[n].duck}) AS n, {bits(n, CFG)} AS bits, {bits(n, cfg)} AS {name}" for n in ALL)


_ONE_PAIR, _NO_FACTOR = replace(CFG, k=1), replace(CFG, factors=False)


def ablation_level2(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Without level 2: every vector takes the pair that was the best of most sampled ones."""
    return _ablation(spark, sf_dir, _ONE_PAIR, "bits_without_level2")


def ablation_factor(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Without the factor: exponents alone."""
    return _ablation(spark, sf_dir, _NO_FACTOR, "bits_without_factor")


QUERIES |= {"ablation_level2": ablation_level2, "ablation_factor": ablation_factor}
ORACLE_SQL |= {"ablation_level2": _ablation_sql(_ONE_PAIR, "bits_without_level2"), "ablation_factor": _ablation_sql(_NO_FACTOR, "bits_without_factor")}

for _name in ("value", "quantity", "discount", "zero_heavy"):
    QUERIES[f"int_widths_{_name}"] = _by_group(analysis.integer_widths, _name)
    ORACLE_SQL[f"int_widths_{_name}"] = f"""WITH {duck.numbered(COLUMNS[_name], CFG)},
d AS (SELECT vec, idx, {duck.encode('x', '14', '12')} AS d FROM v),
s AS (SELECT *, d - lag(d) OVER (PARTITION BY vec ORDER BY idx) AS step FROM d),
z AS (SELECT *, CASE WHEN step >= 0 THEN 2 * step ELSE -2 * step - 1 END AS zz FROM s)
SELECT vec, ({duck.bit_length('max(d) - min(d)')})::BIGINT AS for_width, ({duck.bit_length('coalesce(max(zz), 0)')})::BIGINT AS delta_width,
  count(*) FILTER (step IS NULL OR step <> 0) AS runs, count(DISTINCT d) AS dict_size, ({duck.bit_length('count(DISTINCT d) - 1')})::BIGINT AS dict_width FROM z GROUP BY vec"""

for _name in ("zero_heavy", "angle", "quantity", "value", "n_chars"):
    QUERIES[f"cascade_choice_{_name}"] = _by_group(analysis.cascades, _name)
    ORACLE_SQL[f"cascade_choice_{_name}"] = duck.cascades(COLUMNS[_name], CFG)


def _stored(spark: SparkSession, rows: DataFrame, name: str, order: list[str] | None = None, exact: bool = False) -> DataFrame:
    """A column compressed, written as a table and read again by Spark's reader."""
    path = shared_path(spark, "stored")
    table.write(table.compress(rows, "x", order, cfg=CFG, exact_cuts=exact), path, name)
    return table.read(spark, path, name)


def _scan(name: str):
    """Count, least and largest value, and the exact sum of the values decoded from the written table."""

    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        rows, _ = _rows(spark, sf_dir, name)
        return table.aggregate(_stored(spark, rows, name)).select("n", "low", "high", F.col("scaled").cast("bigint").alias("cents"))

    return query


def _sum_encoded(name: str):
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        rows, _ = _rows(spark, sf_dir, name)
        return table.sum_encoded(_stored(spark, rows, name)).select("n", (F.col("total") * 100).cast("bigint").alias("cents"))

    return query


for _name in PLAIN:
    _c = COLUMNS[_name]
    QUERIES[f"scan_{_name}"] = _scan(_name)
    ORACLE_SQL[f"scan_{_name}"] = f"SELECT count(*) AS n, min({_c.expr}) AS low, max({_c.expr}) AS high, sum(cast(round({_c.expr} * 100) AS BIGINT))::BIGINT AS cents FROM {_c.table}"
    QUERIES[f"sum_encoded_{_name}"] = _sum_encoded(_name)
    ORACLE_SQL[f"sum_encoded_{_name}"] = f"SELECT count(*) AS n, sum(cast(round({_c.expr} * 100) AS BIGINT))::BIGINT AS cents FROM {_c.table}"


def sum_encoded_wide(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sums beyond 64 bits, and of columns with nulls, NaN and infinities: of order keys times 10**13 and of totals with holes.

    10**13 has 31 significant bits, so a double holds it times 22 bits of a key and no more: keys enter in three parts, each of them exact.
    """
    orders = spark.read.parquet(f"{sf_dir}/orders.parquet")
    columns = {
        **{f"wide{at}": f"cast({part} << {at} as double) * 1e13D" for at, part in ((0, "(o_orderkey & 4194303)"), (22, "(o_orderkey >> 22 & 4194303)"), (44, "(o_orderkey >> 44)"))},
        "odd": "case o_orderkey % 7 when 0 then null when 1 then cast('NaN' as double) when 2 then cast('Infinity' as double) else o_totalprice end",
    }
    parts = []
    for name, expr in columns.items():
        got = table.sum_encoded(_stored(spark, orders.selectExpr(f"{expr} as x"), name))
        parts.append(got.select(F.lit(name).alias("name"), "n", "not_finite", "digits"))
    *wide, odd = parts
    whole = reduce(DataFrame.unionByName, wide).agg(F.max("n").alias("n"), F.sum("not_finite").alias("not_finite"), F.sum(F.col("digits").cast("decimal(38,0)")).cast("string").alias("digits"))
    return whole.select(F.lit("wide").alias("name"), "n", "not_finite", "digits").unionByName(odd)


QUERIES["sum_encoded_wide"] = sum_encoded_wide
ORACLE_SQL["sum_encoded_wide"] = """SELECT 'wide' AS name, count(*) AS n, 0::BIGINT AS not_finite, (sum(o_orderkey::HUGEINT) * 10000000000000)::VARCHAR AS digits FROM orders
UNION ALL SELECT 'odd', count(*) FILTER (o_orderkey % 7 <> 0), count(*) FILTER (o_orderkey % 7 IN (1, 2)),
  regexp_replace(regexp_replace((sum(cast(o_totalprice AS DECIMAL(18,2))) FILTER (o_orderkey % 7 > 2))::VARCHAR, '0+$', ''), '[.]$', '') FROM orders"""

_LO, _HI = 20000.0, 25000.0


def _price_range(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows, _ = _rows(spark, sf_dir, "price")
    return _stored(spark, rows, "price", ["x"], exact=True)


def skip_range_price(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Prices in a range out of a written table sorted by price: rows, and vectors that were read and decoded, in one pass."""
    return table.scan_totals(_price_range(spark, sf_dir), _LO, _HI).select("rows", F.col("scaled").cast("bigint").alias("cents"), "vectors_read")


def skip_stats_price(spark: SparkSession, sf_dir: str) -> DataFrame:
    """vectors, vectors_read of ranges of growing width, over the same table."""
    frame = _price_range(spark, sf_dir)
    parts = [table.scan_stats(frame, _LO, _LO + w).select(F.lit(w).alias("wide"), "vectors", "vectors_read") for w in (10, 1000, 5000, 50000)]
    return reduce(DataFrame.unionByName, parts)


_ZONES = f"SELECT min(x) AS lo, max(x) AS hi FROM (SELECT l_extendedprice AS x, (row_number() OVER (ORDER BY l_extendedprice) - 1) // {CFG.vector} AS vec FROM lineitem) GROUP BY vec"
QUERIES |= {"skip_range_price": skip_range_price, "skip_stats_price": skip_stats_price}
ORACLE_SQL["skip_range_price"] = f"""SELECT (SELECT count(*) FROM lineitem WHERE l_extendedprice BETWEEN 20000 AND 25000) AS rows,
(SELECT sum(cast(round(l_extendedprice * 100) AS BIGINT))::BIGINT FROM lineitem WHERE l_extendedprice BETWEEN 20000 AND 25000) AS cents,
(SELECT count(*) FROM ({_ZONES}) WHERE hi >= 20000 AND lo <= 25000) AS vectors_read"""
ORACLE_SQL["skip_stats_price"] = f"SELECT w::INTEGER AS wide, count(*) AS vectors, count(*) FILTER (hi >= 20000 AND lo <= 20000 + w) AS vectors_read FROM ({_ZONES}), (SELECT unnest([10, 1000, 5000, 50000]) AS w) GROUP BY w"


def skip_range_ts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events of ten days by way of zones on the time column, itself compressed as whole microseconds, written in its order after one shuffle."""
    events = spark.read.parquet(f"{sf_dir}/events.parquet").selectExpr("cast(unix_micros(cast(ts as timestamp)) as double) as x")
    lo, hi = 1704067200e6 + 5 * 86400e6, 1704067200e6 + 15 * 86400e6
    got = table.scan_totals(_stored(spark, events, "ts", ["x"]), lo, hi, scale=1)
    return got.select(F.col("rows").alias("n"), F.col("low").cast("bigint").alias("first"), F.col("high").cast("bigint").alias("last"))


QUERIES["skip_range_ts"] = skip_range_ts
ORACLE_SQL["skip_range_ts"] = "SELECT count(*) AS n, min(epoch_us(ts)) AS first, max(epoch_us(ts)) AS last FROM events WHERE epoch_us(ts) BETWEEN 1704067200000000 + 5 * 86400000000 AND 1704067200000000 + 15 * 86400000000"


def _comp(name: str):
    """The column compressed and written as a table, and what its metadata then says."""

    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        rows, order = _rows(spark, sf_dir, name)
        got = _stored(spark, rows, name, order, exact=True)
        return got.agg(F.count(F.lit(1)).alias("vectors"), F.sum("n").cast("bigint").alias("n"), F.min("zmin").alias("low"), F.max("zmax").alias("high"))

    return query


for _name in ("price", "totalprice", "value", "angle", "quantity"):
    QUERIES[f"comp_{_name}"] = _comp(_name)
    ORACLE_SQL[f"comp_{_name}"] = f"SELECT (count(*) + {CFG.vector - 1}) // {CFG.vector} AS vectors, count(*) AS n, min({COLUMNS[_name].expr}) AS low, max({COLUMNS[_name].expr}) AS high FROM {COLUMNS[_name].table}"


def value_at(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One value of a written table: equality filters on the vector reach the reader."""
    rows, order = _rows(spark, sf_dir, "value")
    got = table.value_at(_stored(spark, rows, "value", order, exact=True), 0, 3, 17)
    return got.select("rg", F.col("vec").cast("bigint").alias("vec"), F.col("pos").cast("bigint").alias("pos"), "x")


QUERIES["value_at"] = value_at
ORACLE_SQL["value_at"] = f"WITH {duck.numbered(COLUMNS['value'], CFG)} SELECT rg, vec, idx % {CFG.vector} AS pos, x FROM v WHERE vec = 3 AND idx % {CFG.vector} = 17"


def scan_baselines(spark: SparkSession, sf_dir: str) -> DataFrame:
    """codec, n, low, high: event values written under every codec compared with, then read back and decoded in full."""
    from vecfloat import baselines

    rows, _ = _rows(spark, sf_dir, "value")
    parts = []
    for codec in baselines.CODECS:
        path = shared_path(spark, "baseline")
        frame = baselines.encoded(rows, "x", codec, cfg=CFG)
        frame.write.parquet(path)
        got = baselines.aggregate(spark.read.schema(frame.schema).parquet(path), CFG)
        parts.append(got.select(F.lit(codec).alias("codec"), "n", "low", "high"))
    return reduce(DataFrame.unionByName, parts)


QUERIES["scan_baselines"] = scan_baselines
ORACLE_SQL["scan_baselines"] = "SELECT unnest(['XPREV', 'XFLAG', 'XWIN', 'XBYTE', 'DECV', 'XERASE', 'ADAPT', 'CASC', 'BLOCKZ', 'BLOCKZ256K', 'RAW', 'RAWFOR', 'FRB']) AS codec, n, low, high FROM (SELECT count(*) AS n, min(value) AS low, max(value) AS high FROM events)"
