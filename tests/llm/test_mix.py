from __future__ import annotations

import math
import random
import struct
from collections import Counter, defaultdict

import pytest
import xxhash
from pyspark.sql import functions as F

from vecfloat.llm import source_mix

SF = "/root/testdata/sf0.001"


def size(text):
    return len((text or "").encode().split())


def targets(sizes, weights=(3, 1, 2), share=1.5, cap=2.0):
    """Share out by weight, stop at the cap, share the excess again until none is above."""
    names = sorted((s for s in sizes if s is not None), key=lambda s: [ord(c) for c in s]) + ([None] if None in sizes else [])
    weight = {s: weights[i % len(weights)] for i, s in enumerate(names)}
    full, left = {}, share * sum(sizes.values())
    while True:
        open_ = [s for s in names if s not in full]
        if not open_:
            break
        level = left / sum(weight[s] for s in open_)
        over = [s for s in open_ if level * weight[s] >= cap * sizes[s]]
        if not over:
            return full | {s: level * weight[s] for s in open_}
        for s in over:
            full[s] = cap * sizes[s]
            left -= full[s]
    return full


def check(rows, got):
    """rows: (id, source, text)"""
    sizes = defaultdict(int)
    for _, s, t in rows:
        sizes[s] += size(t)
    want = targets(sizes)
    assert Counter((r.doc_id, r["size"]) for r in got) == Counter((i, size(t)) for i, _, t in rows)
    for r in got:
        assert 0 <= r.taken <= 2 * r["size"] and r.taken == r.copies * r["size"]
    by = defaultdict(list)
    source = {i: s for i, s, _ in rows}
    for r in got:
        by[source[r.doc_id]].append(r)
    for s, rs in by.items():
        assert all(r.source_size == sizes[s] and r.target == pytest.approx(want[s], rel=1e-9, abs=1e-9) for r in rs)
        # the number of copies keeps its expectation to within the last toss; words follow it closely
        p = want[s] / sizes[s] if sizes[s] else 0
        assert abs(sum(r.copies for r in rs) - p * len(rs)) < 1 + 1e-6
        assert abs(sum(r.taken for r in rs) - want[s]) <= 2 * max(r["size"] for r in rs) + 0.06 * want[s]
        assert all(int(p) <= r.copies <= int(p) + 1 for r in rs if not (p == 2 and r.copies == 2))


def test_on_documents(spark, small_docs):
    rows = [(r.doc_id, r.source, r.text) for r in small_docs.collect()]
    got = source_mix.op2(spark, SF).collect()
    check(rows, got)
    assert sorted(map(tuple, got)) == sorted(map(tuple, source_mix.mixture(small_docs.repartition(7)).collect()))


@pytest.mark.parametrize("fan_in", [2, 5, 128])
def test_one_source_holds_most(spark, fan_in):
    rng = random.Random(1)
    rows = [(i, "hot" if i % 3 else f"s{i % 7}", " ".join("w" for _ in range(rng.choice([0, 1, 5, 40, 300])))) for i in range(900)]
    docs = spark.createDataFrame(rows, "doc_id long, source string, text string")
    check(rows, source_mix.mixture(docs, fan_in=fan_in).collect())


def test_chances_are_kept(spark):
    """Over many seeds each document is taken as often as its expectation says."""
    docs = spark.createDataFrame([(i, "a" if i < 8 else "b", "w " * (10 + i % 4)) for i in range(16)], "doc_id long, source string, text string")
    total, runs = Counter(), 24
    for seed in range(runs):
        for r in source_mix.mixture(docs, seed=seed, fan_in=4).collect():
            total[r.doc_id] += r.copies / (r.target / r.source_size)
    assert all(0.6 < total[i] / runs < 1.4 for i in range(16))


def test_on_odd_rows(odd_docs, odd_rows):
    rows = [(r[0], r[3], r[1]) for r in odd_rows]
    got = source_mix.mixture(odd_docs).collect()
    assert Counter((r.doc_id, r["size"]) for r in got) == Counter((i, size(t)) for i, _, t in rows)
    kept = source_mix.mixed_documents(odd_docs)
    assert kept.columns == odd_docs.columns
    taken = Counter()
    for r in got:
        taken[r.doc_id] += r.copies if r["size"] else 0
    unique = {i for i, n in Counter(r[0] for r in odd_rows).items() if n == 1}
    seen = Counter(r.doc_id for r in kept.collect())
    assert all(seen[i] == taken[i] for i in unique)


def test_on_nothing(spark, no_docs):
    assert source_mix.mixture(no_docs).count() == 0 and source_mix.mixed_documents(no_docs).count() == 0
    blank = spark.createDataFrame([(1, None, None), (2, "a", "")], "doc_id long, source string, text string")
    assert {(r.doc_id, r.taken, r.target) for r in source_mix.mixture(blank).collect()} == {(1, 0, 0.0), (2, 0, 0.0)}


def test_no_python_in_the_plan(small_docs):
    plan = source_mix.mixture(small_docs)._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan and "Pandas" not in plan


def chained(*values):
    """Spark's xxhash64 of integers ("i"), longs and strings: each value's hash seeds the next, nulls are passed over."""
    h = 42
    for v in values:
        if v is not None:
            raw = v.encode() if isinstance(v, str) else struct.pack("<i", v[0]) if isinstance(v, tuple) else struct.pack("<q", v)
            h = xxhash.xxh64_intdigest(raw, seed=h)
    return h


def signed(h):
    return (h ^ 1 << 63) - (1 << 63)


def brute_copies(groups, like, seed, fan_in):
    """groups: (doc_id, source, size, rows, source_size, target) -> copies of each, by folding lists."""

    def toss(depth, a, b):
        return (chained((seed,), (depth,), a["h"], a["id"], b["h"], b["id"]) >> 11) * 2.0**-53

    copies, waiting = {}, []
    for g in groups:
        i, source, size_, rows, source_size, target = g
        expected = target / source_size * rows if source_size else 0.0
        copies[g[:3]] = math.floor(expected)
        if expected > math.floor(expected):
            waiting.append({"g": g[:3], "source": source, "like": like[size_], "size": size_, "h": signed(chained(i, source, size_)), "id": i, "f": expected - math.floor(expected)})
    blocks = max(1, math.ceil(len(groups) / fan_in))
    levels = 1 + math.ceil(math.log(blocks, fan_in) - 1e-9) if blocks > 1 else 1
    for e in waiting:
        e["block"] = e["h"] % blocks
    for depth in range(levels + 1):
        units = defaultdict(list)
        for e in waiting:
            units[(e["source"],) if depth == levels else (e["source"], e["like"], e["block"])].append(e)
        waiting = []
        for unit in units.values():
            carry, *rest = sorted(unit, key=lambda e: (e["like"], e["size"], e["h"], e["id"] is not None, e["id"] or 0))
            for x in rest:
                both = carry["f"] + x["f"]
                over = both >= 1
                wins = toss(depth, carry, x) * (2 - both if over else both) < (1 - carry["f"] if over else x["f"])
                out, carry = (x, carry) if wins == over else (carry, x)
                copies[out["g"]] += over
                carry = carry | {"f": both - 1 if over else both}
            if depth == levels:
                copies[carry["g"]] += toss(depth + 1, carry, carry) < carry["f"]
            else:
                waiting.append(carry | {"block": carry["block"] // fan_in})
    return copies


@pytest.mark.parametrize("fan_in", [3, 128])
def test_against_a_fold_over_lists(spark, small_docs, fan_in):
    got = source_mix.mixed(small_docs, seed=5, fan_in=fan_in).collect()
    sizes = spark.createDataFrame([(r["size"],) for r in got], "size long").distinct()
    like = {r["size"]: r.like for r in sizes.select("size", F.floor(F.log2(F.col("size") + 1) * 8).alias("like")).collect()}
    groups = [(r.doc_id, r.source, r["size"], r.rows, r.source_size, r.target) for r in got]
    assert {(r.doc_id, r.source, r["size"]): r.copies for r in got} == brute_copies(groups, like, 5, fan_in)


def test_repeated_rows_share_their_copies_exactly(spark):
    """Rows alike in id, source and size take as many copies together as their group has."""
    rows = [(i % 3 if i % 2 else None, f"w{i} " * 5, "s", i) for i in range(60)] + [(7, "same text here", "t", None)] * 9
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string, mix_turn int").repartition(5)
    want = {(r.doc_id, r.source): r.copies for r in source_mix.mixed(docs).collect()}
    kept = source_mix.mixed_documents(docs).collect()
    assert Counter((r.doc_id, r.source) for r in kept) == Counter(want)
    assert sorted(map(repr, kept)) == sorted(map(repr, source_mix.mixed_documents(docs.repartition(2)).collect()))
