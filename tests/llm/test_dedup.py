from __future__ import annotations

import hashlib
import random
import re
from collections import Counter, defaultdict

import pytest

from vecfloat.llm import stream_dedup
from vecfloat.llm._stage import new_path
from vecfloat.llm.components import components
from vecfloat.llm.minhash_dedup import NearConfig, near_deduplicated, near_duplicates, op1
from vecfloat.llm.stream_dedup import StreamDeduplicator, deduplicated, exact_duplicates

SF = "/root/testdata/sf0.001"


def shingles(text, k):
    words = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m.group().lower(), text or ""))
    return {tuple(words[i : i + k]) for i in range(len(words) - k + 1)} if len(words) >= k else ({tuple(words)} if words else set())


def brute_components(rows, k, percent=80):
    """rows: (id, text) -> id -> (set size, least id reachable)."""
    sets = [(i, shingles(t, k)) for i, t in rows]
    parent = {i: i for i, _ in sets}

    def root(a):
        while parent[a] != a:
            a = parent[a]
        return a

    for x in range(len(sets)):
        for y in range(x):
            (i, a), (j, b) = sets[x], sets[y]
            common = len(a & b)
            if common and 100 * common >= percent * (len(a) + len(b) - common):
                p, q = root(i), root(j)
                parent[max(p, q)] = min(p, q)
    return {i: (len(s), root(i)) for i, s in sets}


def test_exact_against_duckdb(spark, same_rows):
    same_rows(stream_dedup.op10(spark, SF), stream_dedup.OP10_SQL, SF)


def test_exact_on_odd_rows(odd_docs, odd_rows):
    groups = defaultdict(list)
    for r in odd_rows:
        groups[r[1] or ""].append(r[0])
    want = []
    for text, ids in groups.items():
        keep = max((i for i in ids if i is not None), default=None)
        want += [(i, keep, len(ids), i == keep, hashlib.sha256(text.encode()).hexdigest()) for i in ids]
    got = [tuple(r) for r in exact_duplicates(odd_docs).collect()]
    assert Counter(got) == Counter(want)
    kept = deduplicated(odd_docs)
    assert kept.columns == odd_docs.columns
    assert Counter((r.text or "") for r in kept.collect()) == Counter(groups.keys())


def test_exact_on_nothing(no_docs):
    assert exact_duplicates(no_docs).count() == 0 and deduplicated(no_docs).count() == 0


def test_state_lives_on_across_streams(spark):
    """A second stream into the same folder meets the digests of the first."""
    state = StreamDeduplicator(spark)
    arrivals = new_path(spark, "arrivals")
    for ids in ([1, 5], [3, 9]):
        rows = spark.createDataFrame([(i, "same" if i != 9 else "other") for i in ids], "id long, text string")
        rows = rows.withColumn("digest", stream_dedup.content_digest()).selectExpr("digest", "id", "struct(id) as locator")
        rows.write.mode("append").parquet(arrivals)
        state.ingest(spark.readStream.schema(rows.schema).parquet(arrivals))
    for opened in (state, StreamDeduplicator(spark, state.folder)):  # also by another object, as after a restart
        assert {(r.keep.id, r.group_size) for r in opened.groups().collect()} == {(5, 3), (9, 1)}
    with pytest.raises(ValueError, match="nothing was ingested"):
        StreamDeduplicator(spark).groups()


def test_equal_digests_of_different_texts_are_told_apart(spark, monkeypatch):
    """With a digest that always collides, the byte check still finds the groups."""
    from pyspark.sql import functions as F

    monkeypatch.setattr(stream_dedup, "content_digest", lambda text="text": F.unhex(F.lit("00")))
    docs = spark.createDataFrame([(1, "a"), (2, "b"), (3, "a"), (4, "c"), (5, "b"), (6, "b")], "doc_id long, text string")
    got = {r.doc_id: (r.keep_id, r.group_size) for r in exact_duplicates(docs).collect()}
    assert got == {1: (3, 2), 3: (3, 2), 2: (6, 3), 5: (6, 3), 6: (6, 3), 4: (4, 1)}


@pytest.mark.parametrize("seed", range(2))
def test_components_against_union_find(spark, seed):
    rng = random.Random(seed)
    edges = [(rng.randrange(300), rng.randrange(300)) for _ in range(220)] + [(i, i + 1) for i in range(400, 440)] + [(500, i) for i in range(501, 560)] + [(7, 7)]
    parent = {i: i for e in edges for i in e}

    def root(a):
        while parent[a] != a:
            a = parent[a]
        return a

    for a, b in edges:
        p, q = root(a), root(b)
        parent[max(p, q)] = min(p, q)
    want = {i: root(i) for i in parent if root(i) != i}
    assert {r.node: r.root for r in components(spark.createDataFrame(edges, "u long, v long")).collect()} == want
    assert components(spark.createDataFrame([], "u long, v long")).count() == 0


def test_near_on_documents(spark, small_docs):
    want = brute_components([(r.doc_id, r.text) for r in small_docs.collect()], 4)
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in op1(spark, SF).collect()}
    assert got == want


@pytest.mark.parametrize("block", [256, 7])
def test_near_in_a_dense_group(spark, block):
    """Copies of one text with more and more edits: many buckets stay open, blocks are cut, no link is lost."""
    rng = random.Random(3)
    base = [f"w{i}" for i in range(60)]
    rows = []
    for i in range(120):
        words = list(base)
        for _ in range(rng.randrange(0, 5)):
            words[rng.randrange(60)] = f"z{rng.randrange(9)}"
        rows.append((i, " ".join(words)))
    rows += [(200 + i, " ".join(rng.choice("abcdefghij") + str(rng.randrange(40)) for _ in range(50))) for i in range(60)]
    want = brute_components(rows, 5)
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in near_duplicates(spark.createDataFrame(rows, "doc_id long, text string"), NearConfig(block=block)).collect()}
    assert got == want


def test_near_on_odd_rows(odd_docs, odd_rows):
    rows = [(r[0], r[1]) for r in odd_rows if r[0] is not None]
    want = brute_components(dict(rows).items(), 5)
    got = Counter((r.doc_id, r.n_shingles, r.component_id, r.kept) for r in near_duplicates(odd_docs).collect())
    assert sum(got.values()) == len(odd_rows)
    for i, _ in rows:
        n, c = want[i]
        assert got[i, n, c, i == c] >= 1
    # the row without an id belongs to the group of its text, and another row stands for it
    assert got[None, 4, 9, False] == 1
    kept = near_deduplicated(odd_docs)
    assert kept.columns == odd_docs.columns
    assert {r.doc_id for r in kept.collect()} >= {i for i, (_, c) in want.items() if i == c}


def test_near_on_nothing(spark, no_docs):
    assert near_duplicates(no_docs).count() == 0 and near_deduplicated(no_docs).count() == 0
    blank = spark.createDataFrame([(1, None), (2, " "), (3, "")], "doc_id long, text string")
    assert {(r.doc_id, r.component_id, r.kept) for r in near_duplicates(blank).collect()} == {(1, 1, True), (2, 2, True), (3, 3, True)}


def test_near_tells_rows_apart_without_ids_and_with_repeated_ones(spark):
    """Rows are classed by their own texts where ids are null or repeat, and one row of each group stays."""
    text = lambda name, last="end": " ".join(f"{name}{i}" for i in range(40)) + " " + last
    rows = [
        (1, text("a")), (None, text("a")), (None, text("b")),  # one copy without an id, one clean row without
        (2, text("c")), (7, text("c", "fin")), (7, text("d")),  # a repeated id, one of its texts a near copy
        (None, text("e")), (None, text("e", "fin")),  # near copies, none with an id
        (None, text("f")), (None, text("f")), (None, None), (8, text("g")), (8, text("g", "fin")),
    ]
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    kept = Counter((r.doc_id, r.text) for r in near_deduplicated(docs).collect())
    for row in [rows[0], rows[2], rows[3], rows[5], rows[8], rows[10]]:
        assert kept[row] == 1, row
    assert kept[rows[1]] + kept[rows[4]] == 0
    assert kept[rows[6]] + kept[rows[7]] == 1 and kept[rows[11]] + kept[rows[12]] == 1
    assert sum(kept.values()) == 8
    got = Counter((r.doc_id, r.component_id, r.kept) for r in near_duplicates(docs).collect())
    assert got == {(1, 1, True): 1, (None, 1, False): 1, (None, None, True): 4, (None, None, False): 2, (2, 2, True): 1, (7, 2, False): 1, (7, 7, True): 1, (8, 8, True): 1, (8, 8, False): 1}
