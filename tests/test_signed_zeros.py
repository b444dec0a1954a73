"""Negative zeros count as the SQL has them, as the number 0, and still come back with their sign."""

from __future__ import annotations

import os
from dataclasses import replace

import numpy as np
import pytest

from vecfloat.config import TEST_CONFIG
from vecfloat.kernels import rowgroup
from vecfloat.queries import ORACLE_SQL, QUERIES

SMALL = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def signed(tmp_path_factory):
    """The smallest tables, with a negative zero as every seventh balance."""
    import duckdb

    folder = tmp_path_factory.mktemp("signed")
    for name in os.listdir(SMALL):
        if name != "customer.parquet":
            os.symlink(f"{SMALL}/{name}", folder / name)
    balances = "CASE WHEN c_custkey % 7 = 3 THEN '-0.0'::DOUBLE ELSE c_acctbal END AS c_acctbal"
    duckdb.sql(f"COPY (SELECT * REPLACE ({balances}) FROM '{SMALL}/customer.parquet') TO '{folder}/customer.parquet'")
    return str(folder)


def test_best_pairs(spark, same_rows, signed):
    for key in ("bestpair_bruteforce_c_acctbal", "dec_roundtrip_c_acctbal"):
        same_rows(QUERIES[key](spark, signed), ORACLE_SQL[key], signed)


def test_best_pairs_of_floats(spark, same_rows, signed):
    same_rows(QUERIES["f32_dec_c_acctbal"](spark, signed), ORACLE_SQL["f32_dec_c_acctbal"], signed)


def test_best_pairs_in_single_arithmetic(spark, same_rows, signed):
    same_rows(QUERIES["f32_dec_single_c_acctbal"](spark, signed), ORACLE_SQL["f32_dec_single_c_acctbal"], signed)


@pytest.mark.parametrize("arith", ["double", "float"])
@pytest.mark.parametrize("dtype", [np.float64, np.float32])
def test_signs_come_back(arith, dtype):
    """They are no exceptions and add nothing to the payload, only to the total."""
    x = np.round(np.random.default_rng(4).random(2000) * 100, 1).astype(dtype)
    cfg = replace(TEST_CONFIG, arith32=arith, max_e=10)
    x[[3, 700, 1500]] = 0.0
    plain = rowgroup.encode_group([x[:1024], x[1024:]], cfg, "DEC")
    x[[3, 700, 1500]] = -0.0
    block = rowgroup.encode_group([x[:1024], x[1024:]], cfg, "DEC")
    assert rowgroup.decode(block)[0].tobytes() == x.tobytes()
    assert block.column("n_exc") == plain.column("n_exc") and block.column("payload_bits") == plain.column("payload_bits")
    assert rowgroup.payload_bits(block, "total_bits") - rowgroup.payload_bits(plain, "total_bits") == 3 * (8 * x.itemsize + 16)


def test_fixed_pair(spark, same_rows, signed):
    same_rows(QUERIES["fixed_pair_c_acctbal"](spark, signed), ORACLE_SQL["fixed_pair_c_acctbal"], signed)


def test_success_by_exponent(spark, same_rows, signed):
    same_rows(QUERIES["success_best_e_dataset_c_acctbal"](spark, signed), ORACLE_SQL["success_best_e_dataset_c_acctbal"], signed)


def test_success_at_the_best_exponent(spark, same_rows, signed):
    same_rows(QUERIES["success_best_e_vector_c_acctbal"](spark, signed), ORACLE_SQL["success_best_e_vector_c_acctbal"], signed)


def test_success_at_the_visible_decimals(spark, same_rows, signed):
    same_rows(QUERIES["success_visible_c_acctbal"](spark, signed), ORACLE_SQL["success_visible_c_acctbal"], signed)


def test_ratio_adapt(spark, same_rows, signed):
    same_rows(QUERIES["ratio_adapt"](spark, signed), ORACLE_SQL["ratio_adapt"], signed)


def test_ratio_adaptive(spark, same_rows, signed):
    same_rows(QUERIES["ratio_adaptive"](spark, signed), ORACLE_SQL["ratio_adaptive"], signed)
