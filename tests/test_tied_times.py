"""Events of one time follow one another as in their table, however Spark's tasks hand them over."""

from __future__ import annotations

import os

import pytest

from vecfloat.queries import ORACLE_SQL, QUERIES

SMALL = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def tied(tmp_path_factory):
    """The smallest tables; all events at one time, the first hundred in a small file before the others, which Spark reads first."""
    import duckdb

    folder = tmp_path_factory.mktemp("tied")
    for name in os.listdir(SMALL):
        if name != "events.parquet":
            os.symlink(f"{SMALL}/{name}", folder / name)
    (folder / "events.parquet").mkdir()
    for part, where in enumerate(("event_id < 100", "event_id >= 100")):
        rows = f"SELECT * REPLACE (date_trunc('month', ts) AS ts) FROM '{SMALL}/events.parquet' WHERE {where} ORDER BY event_id"
        duckdb.sql(f"COPY ({rows}) TO '{folder}/events.parquet/part-{part}.parquet'")
    return str(folder)


def _stated(key: str, folder: str) -> set:
    """By the SQL, in one thread, which leaves rows of one time as they stand."""
    import duckdb

    con = duckdb.connect(config={"threads": 1})
    con.execute("SET TimeZone = 'UTC'")
    for name in os.listdir(folder):
        con.execute(f"CREATE VIEW {name.split('.')[0]} AS SELECT * FROM '{folder}/{name}{'/*.parquet' if os.path.isdir(f'{folder}/{name}') else ''}'")
    return set(con.execute(f"SELECT name, n, bits FROM ({ORACLE_SQL[key]})").fetchall())


def _agrees(spark, key: str, folder: str) -> None:
    assert {tuple(r) for r in QUERIES[key](spark, folder).select("name", "n", "bits").collect()} == _stated(key, folder)


def test_ratio_adapt(spark, tied):
    _agrees(spark, "ratio_adapt", tied)


def test_ratio_adaptive(spark, tied):
    _agrees(spark, "ratio_adaptive", tied)
