"""Queries that made their data up read a given table: every row of it counts."""

from __future__ import annotations

import pytest

from vecfloat.queries import ORACLE_SQL, QUERIES

SMALL = "/root/testdata/sf0.001"


def test_fusion_widths_covers_all_events(spark):
    rows, n = QUERIES["fusion_widths"](spark, SMALL).collect(), spark.read.parquet(f"{SMALL}/events.parquet").count()
    assert sorted(r.w for r in rows) == list(range(53)) and all(r.n == n and r.differ == 0 for r in rows)
    assert all(r.w - 1 <= r.width / r.vectors <= r.w for r in rows)


def test_cross_pairs_count_all_events(spark, same_rows):
    """A pair of cells and its mirror, the diagonal once: all pairs of events."""
    rows, n = QUERIES["join_cross_pairs"](spark, SMALL).collect(), spark.read.parquet(f"{SMALL}/events.parquet").count()
    assert sum(r.pairs if r.e == r.f else 2 * r.pairs for r in rows) == n * n
    same_rows(QUERIES["join_cross_pairs"](spark, SMALL), ORACLE_SQL["join_cross_pairs"], SMALL)
