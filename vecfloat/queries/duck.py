"""Building blocks of DuckDB SQL that state each method on the raw tables, apart from the Spark code."""

from __future__ import annotations

from vecfloat.columns import Column
from vecfloat.config import CodecConfig

P10 = "[" + ", ".join(f"1e{i}" for i in range(22)) + "]"
I10 = "[" + ", ".join(f"1e-{i}" for i in range(22)) + "]"
K = "6755399441055744e0"


def numbered(c: Column, cfg: CodecConfig) -> str:
    """CTE v(idx, vec, rg, x)."""
    return f"""v AS (SELECT idx, idx // {cfg.vector} AS vec, idx // {cfg.rg_values} AS rg, x FROM (
  SELECT row_number() OVER (ORDER BY {", ".join(c.order)}) - 1 AS idx, {c.expr} AS x FROM {c.duck}))"""


def power(e: str) -> str:
    return f"list_extract({P10}, ({e}) + 1)"


def inverse(e: str) -> str:
    return f"list_extract({I10}, ({e}) + 1)"


def encode(x: str, e: str, f: str) -> str:
    # beyond the constant's range a half can be left; a cast cuts it off in Spark and numpy, and would round it in DuckDB
    return f"try_cast(trunc({x} * {power(e)} * {inverse(f)} + {K} - {K}) AS BIGINT)"


def decode(d: str, e: str, f: str) -> str:
    return f"({d})::DOUBLE * {power(f)} * {inverse(e)}"


def bit_length(u: str) -> str:
    return f"CASE WHEN {u} = 0 THEN 0 ELSE length(bin(({u})::UBIGINT)) END"


def picked(pos: str, n: str, m: int) -> str:
    """Whether position ``pos`` of ``n`` is one of ``m`` equidistant picks."""
    t = f"(({pos} * {m} + {n} - 1) // {n})"
    return f"({n} <= {m} OR ({t} < {m} AND ({t} * {n}) // {m} = {pos}))"


PAIRS = "pairs AS (SELECT a.range AS e, b.range AS f FROM range(22) a, range(22) b WHERE b.range <= a.range)"


def pairs(cfg: CodecConfig) -> str:
    return PAIRS if cfg.factors else "pairs AS (SELECT range AS e, 0 AS f FROM range(22))"


def pair_costs(name: str, source: str, keys: str, e: str = "e", f: str = "f") -> str:
    """CTE ``name``(keys, e, f, n, w, exc, cost) from rows (keys, e, f, x) of ``source``."""
    return f"""{name} AS (
  SELECT {keys}, e, f, n, w, n - good AS exc, n * w + 80 * (n - good) AS cost FROM (
    SELECT {keys}, e, f, count(*) AS n, count(*) FILTER (ok) AS good,
           {bit_length("coalesce((max(d) FILTER (ok))::HUGEINT - (min(d) FILTER (ok))::HUGEINT, 0)")} AS w
    FROM (SELECT {keys}, e, f, d, coalesce({decode("d", e, f)} = x, false) AS ok FROM (
      SELECT {keys}, e, f, x, {encode("x", e, f)} AS d FROM {source}))
    GROUP BY {keys}, e, f))"""


def sampled(c: Column | None, cfg: CodecConfig, source: str | None = None) -> str:
    """CTEs to level 1: s1(rg, vec, x) the sample, best1 each sampled vector's pair, cands(rg, rank, e, f, n), est(rg, ...).

    ``source``: CTEs that end in v(idx, vec, rg, x), in place of the column's own.
    """
    return f"""{source or numbered(c, cfg)},
sized AS (SELECT *, count(*) OVER (PARTITION BY vec) AS n, idx - min(idx) OVER (PARTITION BY vec) AS pos FROM v),
groups AS (SELECT rg, count(DISTINCT vec) AS nv, min(vec) AS v0 FROM v GROUP BY rg),
s1 AS (SELECT rg, vec, x FROM sized JOIN groups USING (rg) WHERE {picked("(vec - v0)", "nv", cfg.l1_vectors)} AND {picked("pos", "n", cfg.l1_values)}),
{pairs(cfg)},
{pair_costs("c1", "(SELECT rg, vec, x, e, f FROM s1, pairs)", "rg, vec")},
best1 AS (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY vec ORDER BY cost, e DESC, f DESC) AS r FROM c1) WHERE r = 1),
cands AS (SELECT * FROM (SELECT rg, e, f, count(*) AS n, row_number() OVER (PARTITION BY rg ORDER BY count(*) DESC, e DESC, f DESC) AS rank FROM best1 GROUP BY rg, e, f) WHERE rank <= {cfg.k}),
est AS (SELECT rg, sum(cost)::BIGINT AS sample_bits, sum(n)::BIGINT AS sample_size, CASE WHEN sum(cost) >= {cfg.frb_threshold_bits} * sum(n) THEN 'FRB' ELSE 'DEC' END AS scheme FROM best1 GROUP BY rg)"""


def chosen(c: Column | None, cfg: CodecConfig, source: str | None = None) -> str:
    """More CTEs to level 2: final(rg, vec, e, f, tried, w, exc, bits)."""
    return f"""{sampled(c, cfg, source)},
s2 AS (SELECT rg, vec, x, e, f FROM sized JOIN cands USING (rg) WHERE {picked("pos", "sized.n", cfg.l2_values)}),
{pair_costs("c2", "s2", "rg, vec")},
r2 AS (SELECT c2.*, cands.rank, max(cands.rank) OVER (PARTITION BY c2.vec) AS k FROM c2 JOIN cands USING (rg, e, f)),
m2 AS (SELECT *, coalesce(cost >= min(cost) OVER (PARTITION BY vec ORDER BY rank ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), false) AS worse FROM r2),
t2 AS (SELECT *, worse AND coalesce(lag(worse) OVER (PARTITION BY vec ORDER BY rank), false) AS stops FROM m2),
u2 AS (SELECT *, coalesce(min(rank) FILTER (stops) OVER (PARTITION BY vec), k) AS tried FROM t2),
pick AS (SELECT rg, vec, e, f, CASE WHEN k = 1 THEN 0 ELSE tried END AS tried FROM (
  SELECT *, row_number() OVER (PARTITION BY vec ORDER BY cost, rank) AS r FROM u2 WHERE rank <= tried) WHERE r = 1),
{pair_costs("c3", "(SELECT rg, vec, x, e, f FROM v JOIN pick USING (rg, vec))", "rg, vec")},
final AS (SELECT rg, vec, e, f, tried, w, exc, cost AS bits FROM c3 JOIN pick USING (rg, vec, e, f))"""


def bits(x: str) -> str:
    return f"({x})::BIT::BIGINT"


def front_bits(c: Column, cfg: CodecConfig, width: int = 64, bits_of: str | None = None, source: str | None = None, rule: str = "cost") -> str:
    """CTEs to params(rg, p, b) and words(rg, p, left): the front-bits parameters of each row-group from its sample."""
    raw = bits_of or bits("x")
    mask = (1 << 16) - 1
    order = "total, p" if rule == "cost" else "good DESC, CASE WHEN good THEN p ELSE -p END"
    return f"""{source or sampled(c, cfg)},
cut AS (SELECT range AS p FROM range({width - 16}, {width})),
parts AS (SELECT rg, p, ({raw} >> p) & ({mask} >> (p - {width - 16})) AS lft FROM s1, cut),
freq AS (SELECT rg, p, lft, count(*) AS c, row_number() OVER (PARTITION BY rg, p ORDER BY count(*) DESC, lft) AS r FROM parts GROUP BY rg, p, lft),
sums AS (SELECT rg, p, sum(c) AS n, sum(c) FILTER (r <= 1) AS c0, sum(c) FILTER (r <= 2) AS c1, sum(c) FILTER (r <= 4) AS c2, sum(c) FILTER (r <= 8) AS c3 FROM freq GROUP BY rg, p),
sizes AS (SELECT rg, p, n, CASE WHEN 100 * (n - c0) <= 10 * n THEN 0 WHEN 100 * (n - c1) <= 10 * n THEN 1 WHEN 100 * (n - c2) <= 10 * n THEN 2 ELSE 3 END AS b, c0, c1, c2, c3 FROM sums),
totals AS (SELECT rg, p, b, 100 * (n - CASE b WHEN 0 THEN c0 WHEN 1 THEN c1 WHEN 2 THEN c2 ELSE c3 END) <= 10 * n AS good, n * (p + b) + 32 * (n - CASE b WHEN 0 THEN c0 WHEN 1 THEN c1 WHEN 2 THEN c2 ELSE c3 END) AS total FROM sizes),
params AS (SELECT rg, p, b, total FROM (SELECT *, row_number() OVER (PARTITION BY rg ORDER BY {order}) AS r FROM totals) WHERE r = 1),
words AS (SELECT rg, p, lft FROM freq JOIN params USING (rg, p) WHERE r <= (1 << b)),
fitted AS (SELECT v.rg, params.p AS cut, b AS dict_bits, count(*) AS n, count(*) FILTER (words.lft IS NULL) AS exc
  FROM v JOIN params USING (rg) LEFT JOIN words ON words.rg = v.rg AND words.lft = ({raw} >> params.p) & ({mask} >> (params.p - {width - 16})) GROUP BY v.rg, params.p, b)"""


def adaptive_bits(c: Column | None, cfg: CodecConfig, source: str | None = None) -> str:
    """A query: rg, n, bits of each row-group under the adaptive codec."""
    return f"""WITH {front_bits(c, cfg, source=chosen(c, cfg, source))}
SELECT rg, fitted.n AS n, CASE scheme WHEN 'DEC' THEN dec ELSE fitted.n * (cut + dict_bits) + 32 * exc END AS bits
FROM est JOIN fitted USING (rg) JOIN (SELECT rg, sum(bits) AS dec FROM final GROUP BY rg) USING (rg)"""


def cascades(c: Column, cfg: CodecConfig) -> str:
    """rg, form, n, bits, chosen of all forms of each row-group, as a query."""
    runs = f"""{numbered(c, cfg).replace("v AS (", "v0 AS (", 1)},
e0 AS (SELECT *, {bits('x')} AS b FROM v0),
g0 AS (SELECT *, sum(fresh) OVER (PARTITION BY rg ORDER BY idx) AS run FROM (SELECT *, CASE WHEN b = lag(b) OVER (PARTITION BY rg ORDER BY idx) THEN 0 ELSE 1 END AS fresh FROM e0)),
r0 AS (SELECT rg, run - 1 AS spot, any_value(x) AS x, count(*) AS len FROM g0 GROUP BY rg, run),
i0 AS (SELECT rg, b, any_value(x) AS x, min(idx) AS first FROM e0 GROUP BY rg, b)"""

    def sequence(rows: str) -> str:
        return f"{runs}, v AS (SELECT spot AS idx, rg * {cfg.rg_vectors} + spot // {cfg.vector} AS vec, rg, x FROM ({rows}))"

    by_first = sequence("SELECT rg, row_number() OVER (PARTITION BY rg ORDER BY first) - 1 AS spot, x FROM i0")
    in_order = sequence("SELECT rg, row_number() OVER (PARTITION BY rg ORDER BY x) - 1 AS spot, x FROM i0")
    by_run = sequence("SELECT rg, spot, x FROM r0")

    def differences(source: str) -> str:
        """rg, items, bits of values as first one and packed differences, where the pair restores one of them."""
        span = "PARTITION BY rg ORDER BY idx"
        return f"""WITH {sampled(None, cfg, source)},
d0 AS (SELECT v.rg, idx, x, {encode('x', 'e', 'f')} AS d, e, f FROM v JOIN cands ON cands.rg = v.rg AND rank = 1),
d1 AS (SELECT rg, idx, CASE WHEN coalesce({decode('d', 'e', 'f')} = x, false) THEN d END AS d FROM d0),
d2 AS (SELECT rg, idx, d IS NULL AS bad, coalesce(last_value(d IGNORE NULLS) OVER ({span} ROWS UNBOUNDED PRECEDING), first_value(d IGNORE NULLS) OVER ({span} ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)) AS d FROM d1),
d3 AS (SELECT rg, bad, (d::HUGEINT - lag(d) OVER ({span}) + {3 * 2**63}::HUGEINT) % {2**64}::HUGEINT - {2**63}::HUGEINT AS step FROM d2),
d4 AS (SELECT rg, count(*) AS items, count(*) FILTER (bad) AS bad, {bit_length("coalesce(max(CASE WHEN step >= 0 THEN 2 * step ELSE -2 * step - 1 END), 0)")} AS w FROM d3 GROUP BY rg)
SELECT rg, items, 64 + (items - 1) * w + 96 * bad AS bits FROM d4 WHERE bad < items"""

    lengths = f"SELECT rg, count(*) AS runs, count(*) * ({bit_length('max(len) - min(len)')}) AS bits, bool_and(up) OR bool_and(down) AS ordered FROM (SELECT *, coalesce(x >= lag(x) OVER w, true) AS up, coalesce(x <= lag(x) OVER w, true) AS down FROM r0 WINDOW w AS (PARTITION BY rg ORDER BY spot)) GROUP BY rg"
    return f"""WITH {runs},
size AS (SELECT rg, count(*) AS n FROM v0 GROUP BY rg),
codes AS (SELECT rg, n * ({bit_length('k - 1')}) AS bits FROM size JOIN (SELECT rg, count(*) AS k FROM i0 GROUP BY rg) USING (rg)),
lens AS ({lengths}),
forms AS (
  SELECT rg, 'PLAIN' AS form, 1 AS place, bits FROM ({adaptive_bits(c, cfg)})
  UNION ALL SELECT rg, 'DICT', 2, codes.bits + d.bits FROM codes JOIN ({adaptive_bits(None, cfg, by_first)}) d USING (rg)
  UNION ALL SELECT rg, 'RLE', 3, lens.bits + d.bits FROM lens JOIN ({adaptive_bits(None, cfg, by_run)}) d USING (rg)
  UNION ALL SELECT rg, 'DDICT', 4, codes.bits + d.bits FROM codes JOIN ({differences(in_order)}) d USING (rg)
  UNION ALL SELECT rg, 'DRLE', 5, lens.bits + d.bits FROM lens JOIN ({differences(by_run)}) d USING (rg) WHERE ordered)
SELECT rg, form, n, bits::BIGINT AS bits, (row_number() OVER (PARTITION BY rg ORDER BY bits, place) = 1)::BIGINT AS chosen FROM forms JOIN size USING (rg)"""
