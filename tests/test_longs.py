"""A product of 2**63 is no long: the value is an exception, as in the SQL and in numpy."""

from __future__ import annotations

import os

import pytest

from vecfloat.functions import bits
from vecfloat.queries import ORACLE_SQL, QUERIES

SMALL = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def edges(tmp_path_factory):
    """The smallest tables, with 2**63 as most balances, and values around both ends of a long."""
    import duckdb

    folder = tmp_path_factory.mktemp("edges")
    for name in os.listdir(SMALL):
        if name != "customer.parquet":
            os.symlink(f"{SMALL}/{name}", folder / name)
    balances = "CASE c_custkey % 9 WHEN 1 THEN -9223372036854775808e0 WHEN 2 THEN 9223372036854774784e0 WHEN 3 THEN 922337203685477580.8e0 WHEN 4 THEN c_acctbal ELSE 9223372036854775808e0 END"
    duckdb.sql(f"COPY (SELECT * REPLACE ({balances} AS c_acctbal) FROM '{SMALL}/customer.parquet') TO '{folder}/customer.parquet'")
    return str(folder)


def test_success_by_exponent(spark, same_rows, edges):
    same_rows(QUERIES["success_best_e_dataset_c_acctbal"](spark, edges), ORACLE_SQL["success_best_e_dataset_c_acctbal"], edges)


def test_sql_functions(spark):
    bits.register(spark)
    got = spark.sql("SELECT dec_ok(9223372036854775808D, 0, 0), dec_ok(-9223372036854775808D, 0, 0), dec_ok(4611686018427387904D, 0, 0), dec_encode(9223372036854775808D, 0, 0)").first()
    assert tuple(got) == (False, True, True, None)


def test_success_at_the_best_exponent(spark, same_rows, edges):
    same_rows(QUERIES["success_best_e_vector_c_acctbal"](spark, edges), ORACLE_SQL["success_best_e_vector_c_acctbal"], edges)


def test_success_at_the_visible_decimals(spark, same_rows, edges):
    same_rows(QUERIES["success_visible_c_acctbal"](spark, edges), ORACLE_SQL["success_visible_c_acctbal"], edges)
