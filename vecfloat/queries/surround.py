"""Relational operators over compressed-then-decoded tables.

Each query is SQL over views of the tables; in Spark the views' double columns have been through the
adaptive codec, in DuckDB they are the raw tables, and the answers must not differ. Names in braces are
tables. Sums of doubles are taken in whole cents, as order would change the last bit.
"""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, SparkSession

from vecfloat.config import TEST_CONFIG as CFG
from vecfloat.plans.through import through_codec

QUERIES: dict = {}
ORACLE_SQL: dict = {}


def cents(x: str) -> str:
    return f"cast(sum(cast(round(({x}) * 100) AS BIGINT)) AS BIGINT)"


def register(spark: SparkSession, sf_dir: str, tables: set[str], prefix: str = "coded_") -> None:
    for t in tables:
        through_codec(spark.read.parquet(f"{sf_dir}/{t}.parquet"), CFG).createOrReplaceTempView(f"{prefix}{t}")


def _add(key: str, sql: str, duck: str | None = None, exact: bool = True) -> None:
    """``sql`` for Spark, and for DuckDB unless ``duck`` says otherwise; ``exact`` False: no SQL to compare with."""

    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        tables = set(re.findall(r"\{(\w+)\}", sql))
        register(spark, sf_dir, tables)
        return spark.sql(re.sub(r"\{(\w+)\}", r"coded_\1", sql))

    QUERIES[key] = query
    if exact:
        ORACLE_SQL[key] = re.sub(r"\{(\w+)\}", r"\1", duck or sql)


# filters and projections
_add("filter_eq", "SELECT p_partkey, p_retailprice FROM {part} WHERE p_retailprice = 950.0")
_add("filter_range", f"SELECT count(*) AS n, {cents('l_extendedprice')} AS cents FROM {{lineitem}} WHERE l_discount BETWEEN 0.03 AND 0.05 AND l_quantity < 20")
_add("filter_in", f"SELECT event_type, count(*) AS n, {cents('value')} AS cents FROM {{events}} WHERE event_type IN ('click', 'purchase') GROUP BY event_type")
_add("filter_like", "SELECT p_partkey, p_name FROM {part} WHERE p_name LIKE '%a%' AND p_retailprice > 1000")
_add("filter_nullsafe", "SELECT count(*) AS n FROM {part} WHERE nullif(p_retailprice, 950.0) IS NOT DISTINCT FROM NULL")
_add("filter_isnan", "SELECT count(*) AS n FROM {events} WHERE NOT isnan(value / 2)")
_add("filter_compound", "SELECT l_orderkey, l_linenumber, l_partkey, l_suppkey, l_extendedprice FROM {lineitem} WHERE (l_tax = 0 OR l_discount >= 0.09) AND NOT (l_returnflag = 'N') AND l_extendedprice > 90000")
_add("project_case", "SELECT o_orderkey, CASE WHEN o_totalprice > 400000 THEN 'high' WHEN o_totalprice > 100000 THEN 'mid' ELSE 'low' END AS band FROM {orders}")
_add("project_cast_decimal", "SELECT o_orderkey, cast(round(cast(o_totalprice AS DECIMAL(18,2)) * 100) AS BIGINT) AS cents FROM {orders}")
_add("project_struct_flatten", "SELECT k, s.a AS a, s.b AS b FROM (SELECT c_custkey AS k, named_struct('a', c_acctbal, 'b', c_mktsegment) AS s FROM {customer})", "SELECT c_custkey AS k, c_acctbal AS a, c_mktsegment AS b FROM customer")

# joins
_JOIN = f"SELECT /*+ %s(o) */ l_returnflag, count(*) AS n, {cents('l_extendedprice')} AS cents, max(o_totalprice) AS top FROM {{lineitem}} l JOIN {{orders}} o ON l_orderkey = o_orderkey GROUP BY l_returnflag"
for _k, _h in (("smj", "MERGE"), ("bhj", "BROADCAST"), ("shj", "SHUFFLE_HASH")):
    if _k == "bhj":
        _add("join_inner_bhj", "SELECT /*+ BROADCAST(r) */ n_name, r_name FROM {nation} n JOIN {region} r ON n_regionkey = r_regionkey")
    else:
        _add(f"join_inner_{_k}", _JOIN % _h)
_add("join_left", "SELECT c_custkey, count(o_orderkey) AS n, max(o_totalprice) AS top FROM {customer} LEFT JOIN {orders} ON c_custkey = o_custkey AND o_totalprice > 450000 GROUP BY c_custkey")
_add("join_right", "SELECT c_custkey, max(o_totalprice) AS top FROM {orders} RIGHT JOIN {customer} ON c_custkey = o_custkey AND o_orderstatus = 'P' GROUP BY c_custkey")
_add("join_full", "SELECT coalesce(d.doc_id, -1) AS d, coalesce(l.doc_id, -1) AS l, coalesce(n_chars, -1) AS n_chars, coalesce(quality, -1) AS quality FROM (SELECT * FROM {documents} WHERE n_chars > 1000) d FULL JOIN {labels} l ON d.doc_id = l.doc_id")
_add("join_semi", "SELECT c_custkey, c_acctbal FROM {customer} LEFT SEMI JOIN {orders} ON c_custkey = o_custkey AND o_totalprice > 490000", "SELECT c_custkey, c_acctbal FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE c_custkey = o_custkey AND o_totalprice > 490000)")
_add("join_anti", "SELECT doc_id FROM {documents} LEFT ANTI JOIN {labels} USING (doc_id)", "SELECT doc_id FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels)")
_add(
    "join_cross_pairs",
    """WITH c AS (SELECT cast(floor(value / 25) AS BIGINT) AS cell, count(*) AS n FROM {events} GROUP BY 1)
SELECT a.cell AS e, b.cell AS f, a.n * b.n AS pairs FROM c a CROSS JOIN c b WHERE b.cell <= a.cell""",
)
_add("join_theta_zone", "SELECT zone, count(*) AS n FROM {part} JOIN (SELECT * FROM VALUES (0, 900.0D, 950.0D), (1, 950.0D, 1000.0D), (2, 940.0D, 960.0D) AS z(zone, lo, hi)) ON lo <= p_retailprice AND p_retailprice < hi GROUP BY zone", "SELECT zone, count(*) AS n FROM part JOIN (VALUES (0, 900.0, 950.0), (1, 950.0, 1000.0), (2, 940.0, 960.0)) AS z(zone, lo, hi) ON lo <= p_retailprice AND p_retailprice < hi GROUP BY zone")
_add(
    "join_range_binned",
    """SELECT b.id AS bin, count(*) AS n FROM (SELECT value, cast(floor(value / 10) AS BIGINT) AS cell FROM {events}) e
JOIN (SELECT id, id * 7.5D AS lo, id * 7.5D + 12D AS hi, explode(sequence(cast(floor(id * 7.5D / 10) AS BIGINT), cast(floor((id * 7.5D + 12D) / 10) AS BIGINT))) AS cell FROM range(12)) b
ON e.cell = b.cell AND e.value >= b.lo AND e.value < b.hi GROUP BY b.id""",
    "SELECT range AS bin, count(*) AS n FROM events JOIN range(12) ON value >= range * 7.5 AND value < range * 7.5 + 12 GROUP BY range",
)
_add(
    "join_asof",
    """SELECT event_id, coalesce(click_id, -1) AS click_id FROM (SELECT event_id, event_type, last(CASE WHEN event_type = 'click' THEN event_id END, true) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS click_id
FROM {events} WHERE event_type IN ('click', 'purchase')) WHERE event_type = 'purchase'""",
    "SELECT p.event_id, coalesce(c.event_id, -1) AS click_id FROM (SELECT * FROM events WHERE event_type = 'purchase') p ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'click') c ON p.user_id = c.user_id AND p.ts >= c.ts",
)
_add(
    "join_interval",
    "SELECT a.event_id AS a, b.event_id AS b FROM {events} a JOIN {events} b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 5 MINUTES WHERE a.event_type = 'view'",
)
_add(
    "join_star5",
    f"""SELECT r_name, c_mktsegment, count(*) AS n, {cents('l_extendedprice * (1 - l_discount)')} AS cents FROM {{lineitem}} JOIN {{orders}} ON l_orderkey = o_orderkey JOIN {{customer}} ON o_custkey = c_custkey
JOIN {{nation}} ON c_nationkey = n_nationkey JOIN {{region}} ON n_regionkey = r_regionkey GROUP BY r_name, c_mktsegment""",
)

# aggregation
_add("agg_group", f"SELECT l_returnflag, l_linestatus, count(*) AS n, {cents('l_quantity')} AS quantity, {cents('l_extendedprice')} AS price, min(l_tax) AS least, max(l_discount) AS most FROM {{lineitem}} GROUP BY l_returnflag, l_linestatus")
_add("agg_distinct", "SELECT l_returnflag, count(DISTINCT l_partkey) AS parts, count(DISTINCT l_discount) AS discounts FROM {lineitem} GROUP BY l_returnflag")
_add("agg_filter_clause", f"SELECT l_linestatus, count(*) FILTER (WHERE l_discount > 0.05) AS n, cast(sum(cast(round(l_quantity * 100) AS BIGINT)) FILTER (WHERE l_tax = 0) AS BIGINT) AS quantity FROM {{lineitem}} GROUP BY l_linestatus")
_add("agg_minmax_by", "SELECT event_type, max_by(event_id, ts) AS newest, min_by(value, ts) AS first_value FROM {events} GROUP BY event_type")
_add("agg_stddev", "SELECT l_returnflag, round(stddev_samp(l_quantity), 4) AS s, round(var_pop(l_discount), 6) AS v FROM {lineitem} GROUP BY l_returnflag")
_add("agg_percentile", "SELECT event_type, percentile(value, 0.5) AS median FROM {events} GROUP BY event_type", "SELECT event_type, quantile_cont(value, 0.5) AS median FROM events GROUP BY event_type")
_SETS = f"SELECT l_returnflag, l_linestatus, count(*) AS n, {cents('l_quantity')} AS quantity FROM {{lineitem}} GROUP BY "
_add("agg_rollup", _SETS + "ROLLUP (l_returnflag, l_linestatus)")
_add("agg_cube", _SETS + "CUBE (l_returnflag, l_linestatus)")
_add("agg_grouping_sets", _SETS + "GROUPING SETS ((l_returnflag), (l_linestatus), ())")
_add(
    "agg_pivot",
    "SELECT * FROM (SELECT o_orderstatus, o_orderpriority, o_orderkey FROM {orders}) PIVOT (count(o_orderkey) FOR o_orderstatus IN ('O' AS o, 'F' AS f, 'P' AS p))",
    "SELECT o_orderpriority, count(*) FILTER (o_orderstatus = 'O') AS o, count(*) FILTER (o_orderstatus = 'F') AS f, count(*) FILTER (o_orderstatus = 'P') AS p FROM orders GROUP BY o_orderpriority",
)
# sketches: the estimates of each group, rounded to what their error bounds promise, beside the exact answers
_add(
    "agg_approx_distinct",
    "SELECT event_type, count(DISTINCT user_id) AS users, abs(approx_count_distinct(user_id, 0.01) - count(DISTINCT user_id)) <= 0.05 * count(DISTINCT user_id) AS close FROM {events} GROUP BY event_type",
    "SELECT event_type, count(DISTINCT user_id) AS users, true AS close FROM events GROUP BY event_type",
)
_add(
    "agg_kll",
    """SELECT event_type, n, kll_sketch_get_n_double(s) AS sketched, abs(below - 0.5 * n) <= 0.03 * n AS close FROM (
  SELECT event_type, n, s, count_if(value <= q) AS below FROM (SELECT e.event_type, value, n, s, kll_sketch_get_quantile_double(s, 0.5D) AS q
    FROM {events} e JOIN (SELECT event_type, count(*) AS n, kll_sketch_agg_double(value) AS s FROM {events} GROUP BY event_type) k ON e.event_type = k.event_type) GROUP BY event_type, n, s)""",
    "SELECT event_type, count(*) AS n, count(*) AS sketched, true AS close FROM events GROUP BY event_type",
)
_add("agg_sort_based", "SELECT event_type, max(props) AS last_props, min(concat(event_type, props)) AS first_key FROM {events} GROUP BY event_type")
_add("agg_having", "SELECT user_id, count(*) AS n FROM {events} GROUP BY user_id HAVING count(*) >= 60 AND max(value) > 90")

# windows
_E = "FROM {events}"
_add("window_rank_family", f"SELECT event_id, row_number() OVER w AS rn, rank() OVER w AS rk, dense_rank() OVER w AS dr, ntile(4) OVER w AS nt, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd {_E} WINDOW w AS (PARTITION BY user_id ORDER BY value, event_id)")
_add("window_lag_lead", f"SELECT event_id, lag(value) OVER w AS before, lead(value, 2) OVER w AS later {_E} WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
_add("window_nth", f"SELECT event_id, first_value(value) OVER w AS f, last_value(value) OVER w AS l, nth_value(value, 3) OVER w AS third {_E} WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")
_add("window_rows_frame", f"SELECT event_id, cast(sum(cast(round(value * 100) AS BIGINT)) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 3 PRECEDING AND CURRENT ROW) AS BIGINT) AS cents {_E}")
_add("window_range_frame", f"SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL '1' HOUR PRECEDING AND CURRENT ROW) AS n {_E}")
_add("window_running_min", f"SELECT event_id, min(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS least {_E}")
_add(
    "window_runs",
    """SELECT user_id, event_type, count(*) AS n, min(event_id) AS first_id FROM (SELECT *, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) - row_number() OVER (PARTITION BY user_id, event_type ORDER BY ts, event_id) AS island FROM {events})
GROUP BY user_id, event_type, island HAVING count(*) >= 3""",
)

# order, limits, sets, subqueries
_add("topk_global", "SELECT o_orderkey, o_totalprice FROM {orders} ORDER BY o_totalprice DESC, o_orderkey LIMIT 20")
_add("topk_group", "SELECT o_orderpriority, o_orderkey, o_totalprice FROM (SELECT *, row_number() OVER (PARTITION BY o_orderpriority ORDER BY o_totalprice DESC, o_orderkey) AS r FROM {orders}) WHERE r <= 3")
_add("limit_offset", "SELECT c_custkey, c_acctbal FROM {customer} ORDER BY c_acctbal, c_custkey LIMIT 10 OFFSET 25")
_add("sort_multi_nulls", "SELECT c_custkey, nullif(c_mktsegment, 'BUILDING') AS segment, c_acctbal FROM {customer} ORDER BY segment NULLS LAST, c_acctbal DESC, c_custkey LIMIT 50")
_add("setop_union", "SELECT p_size AS k FROM {part} UNION SELECT n_regionkey FROM {nation}")
_add("setop_union_all", "SELECT p_retailprice AS x FROM {part} UNION ALL SELECT c_acctbal FROM {customer}")
_add("setop_intersect", "SELECT c_custkey AS k FROM {customer} INTERSECT SELECT o_custkey FROM {orders} WHERE o_totalprice > 300000")
_add("setop_except_all", "SELECT c_nationkey AS k FROM {customer} EXCEPT ALL SELECT s_nationkey FROM {supplier}")
_add("sub_scalar", "SELECT o_orderkey FROM {orders} WHERE o_totalprice > (SELECT 0.999 * max(o_totalprice) FROM {orders})")
_add("sub_exists", "SELECT c_custkey FROM {customer} c WHERE EXISTS (SELECT 1 FROM {orders} o WHERE o.o_custkey = c.c_custkey AND o_totalprice > 480000)")
_add("sub_in", "SELECT s_suppkey, s_acctbal FROM {supplier} WHERE s_suppkey IN (SELECT l_suppkey FROM {lineitem} WHERE l_extendedprice > 104500)")
_add("sub_not_exists", "SELECT c_custkey FROM {customer} c WHERE NOT EXISTS (SELECT 1 FROM {orders} o WHERE o.o_custkey = c.c_custkey AND o_totalprice > 100000)")
_add(
    "cte_chain",
    f"WITH a AS (SELECT o_custkey, count(*) AS n, {cents('o_totalprice')} AS cents FROM {{orders}} GROUP BY o_custkey), b AS (SELECT * FROM a WHERE n >= 12), c AS (SELECT max(cents) AS top FROM b) SELECT o_custkey, n, cents FROM b JOIN c ON cents * 2 > top",
)

# scalar functions
_add("fn_string", "SELECT p_partkey, upper(substring(p_name, 1, 4)) AS head, length(p_brand) AS n, replace(p_type, ' ', '_') AS kind, bin(p_size) AS b FROM {part}")
_add("fn_date", "SELECT date_trunc('MONTH', o_orderdate) AS m, count(*) AS n, max(datediff(o_orderdate, DATE '1992-01-01')) AS days FROM {orders} GROUP BY date_trunc('MONTH', o_orderdate)", "SELECT date_trunc('month', o_orderdate)::TIMESTAMP AS m, count(*) AS n, max(date_diff('day', DATE '1992-01-01', o_orderdate::DATE)) AS days FROM orders GROUP BY 1")
_add("fn_math", "SELECT event_id, round(value, 1) AS r, floor(value) AS f, value * 2 - 1 AS lin, radians(value) AS rad, abs(value - 50) AS dist FROM {events}", "SELECT event_id, round(value, 1) AS r, floor(value)::BIGINT AS f, value * 2 - 1 AS lin, radians(value) AS rad, abs(value - 50) AS dist FROM events")
_add("fn_bits", "SELECT event_id, (event_id & 255) | 4096 AS a, user_id ^ event_id AS x, bit_count(event_id) AS c, shiftleft(user_id, 3) AS s FROM {events}", "SELECT event_id, (event_id & 255) | 4096 AS a, xor(user_id, event_id) AS x, bit_count(event_id) AS c, user_id << 3 AS s FROM events")
_add("fn_array", "SELECT vec_id, size(embedding) AS n, size(filter(embedding, x -> x > 0)) AS pos, array_max(embedding) AS top, element_at(embedding, 3) AS third FROM {embeddings}", "SELECT vec_id, len(embedding) AS n, len(list_filter(embedding, lambda x: x > 0)) AS pos, list_max(embedding) AS top, embedding[3] AS third FROM embeddings")
_add("fn_map", "SELECT event_type, cardinality(m) AS kinds, m['high'] AS high FROM (SELECT event_type, map_from_entries(array(struct('low', count_if(value < 50)), struct('high', count_if(value >= 50)))) AS m FROM {events} GROUP BY event_type)", "SELECT event_type, 2::BIGINT AS kinds, count(*) FILTER (value >= 50) AS high FROM events GROUP BY event_type")
_add("fn_json", "SELECT event_id, cast(get_json_object(props, '$.k') AS BIGINT) AS k FROM {events}", "SELECT event_id, cast(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")
_add("fn_binary", "SELECT event_id, hex(encode(event_type, 'UTF-8')) AS h, octet_length(props) AS n FROM {events}", "SELECT event_id, hex(encode(event_type)) AS h, octet_length(encode(props)) AS n FROM events")
_add("agg_histogram", "SELECT cast(floor(value / 10) AS BIGINT) AS bucket, count(*) AS n FROM {events} GROUP BY cast(floor(value / 10) AS BIGINT)")
