"""Order keys of up to 63 bits: their products with 10**13 are in no double, and the sums stay exact."""

from __future__ import annotations

import pytest

from vecfloat.queries import ORACLE_SQL, QUERIES

SMALL = "/root/testdata/sf0.001"


@pytest.mark.parametrize("key", ["o_orderkey * 6001 + 7", "o_orderkey * 6148914691236517 + 12345"])
def test_sum_encoded_wide(spark, same_rows, tmp_path, key):
    import duckdb

    duckdb.sql(f"COPY (SELECT * REPLACE ({key} AS o_orderkey) FROM '{SMALL}/orders.parquet') TO '{tmp_path}/orders.parquet'")
    same_rows(QUERIES["sum_encoded_wide"](spark, str(tmp_path)), ORACLE_SQL["sum_encoded_wide"], str(tmp_path))
