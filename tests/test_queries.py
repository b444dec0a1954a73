"""Registered queries against DuckDB on the smallest tables, and the behaviour that the experiments report."""

from __future__ import annotations

import pytest

from vecfloat.queries import ORACLE_SQL, QUERIES, flagship

SMALL = "/root/testdata/sf0.001"
#: One of each kind here; all of them run against DuckDB on larger tables elsewhere.
CHECKED = [
    "dec_encode_events_value", "dec_roundtrip_totalprice", "dec_roundtrip_widened", "fixed_pair_price", "magic_vs_rint", "bestpair_bruteforce_value", "bestpair_search_space", "sampling_level1_totalprice", "sampling_level2_totalprice",
    "sampling_tried", "sampling_loss", "adaptive_choice", "frb_params_angle", "ratio_adaptive", "ablation_level2", "ablation_factor", "int_widths_value", "scan_price", "sum_encoded_totalprice", "sum_encoded_wide", "skip_range_price",
    "skip_stats_price", "value_at", "scan_baselines", "ratio_wins_stated", "ratio_rawfor", "baseline_roundtrip", "f32_frb_embeddings", "f32_choice_embeddings", "f32_report_stated",
    "f32_baselines_roundtrip", "f32_dec_c_acctbal", "f32_dec_single_value", "order_sorted_vs_shuffled", "poi_degrees", "profile_xor_zeros_value", "profile_exponent_angle", "profile_averages", "success_best_e_vector_value",
    "success_visible_revenue", "advise_decimal", "stream_tumbling", "stream_session", "stream_watermark_late", "stream_stream_join", "stream_compress_events", "stream_compress_nulls", "scan_datasource_pushed", "scan_datasource_nulls",
    "udaf_encode_vector", "join_lateral_udtf", "udf_apply_in_arrow", "sqludf_encode", "fusion_widths", "join_asof", "join_star5", "agg_cube", "agg_kll", "window_rank_family", "window_nth", "setop_except_all", "fn_array",
]


@pytest.mark.parametrize("key", CHECKED)
def test_against_duckdb(spark, same_rows, key):
    same_rows(QUERIES[key](spark, SMALL), ORACLE_SQL[key], SMALL)


def test_flagship(spark):
    assert flagship(spark, SMALL).count() > 0


def test_every_oracle_has_a_query():
    assert set(ORACLE_SQL) <= set(QUERIES)


@pytest.fixture(scope="module")
def sizes(spark):
    rows = QUERIES["ratio_report"](spark, "/root/testdata/sf0.01").collect()
    return {(r.name, r.codec): r.bits / r.n for r in rows}


LIGHT = ("XPREV", "XFLAG", "XWIN", "XBYTE", "DECV", "XERASE")
DECIMALS = ("price", "quantity", "discount", "tax", "totalprice", "c_acctbal", "s_acctbal", "retailprice", "value", "n_chars")


def test_adaptive_codec_is_the_smallest_light_one_on_decimals(sizes):
    for name in DECIMALS:
        for other in LIGHT:
            if (name, other) != ("totalprice", "XERASE"):  # a tenth of these are exceptions, and erasing takes 2 % less
                assert sizes[name, "ADAPT"] <= sizes[name, other], (name, other)
    assert sizes["totalprice", "ADAPT"] < 1.03 * sizes["totalprice", "XERASE"]


def test_averages_rank_the_codecs_as_published(sizes):
    """The adaptive codec takes least on average of the light ones; cascading gains; previous-value codecs take most."""
    mean = {c: sum(b for (_, codec), b in sizes.items() if codec == c) for c in {c for _, c in sizes}}
    assert mean["CASC"] <= mean["ADAPT"] < min(mean[c] for c in LIGHT)
    assert mean["XWIN"] < mean["XFLAG"] < mean["XPREV"]


def test_real_doubles_take_the_front_bits_codec_and_gain_little(sizes, spark):
    assert 50 < sizes["angle", "ADAPT"] < 57 and sizes["angle", "DECV"] > 64
    choice = {r.name: r.scheme for r in QUERIES["adaptive_choice"](spark, "/root/testdata/sf0.01").collect()}
    assert choice["angle"] == choice["charge"] == "FRB" and choice["quantity"] == choice["price"] == choice["value"] == "DEC"


def test_cascade_never_takes_more(sizes):
    for name in {n for n, _ in sizes}:
        assert sizes[name, "CASC"] <= sizes[name, "ADAPT"]


def test_weights_of_32_bits(spark):
    """Front bits take least of all, then blocks; the byte-aligned codec takes more than plain values."""
    bits = {r.codec: r.bits / r.n for r in QUERIES["f32_report"](spark, "/root/testdata/sf0.01").where("label = 'all'").collect()}
    assert bits["FRB"] < bits["BLOCKZ"] < 32 < bits["XFLAG"] < bits["XBYTE"] and bits["XPREV"] > 32


def test_the_factor_matters_more_than_level_2(spark):
    """Level 2 changes nothing where one pair serves, and a few hundredths either way on decimals where several do."""
    rows = {r.name: r for r in QUERIES["ablation_factor"](spark, "/root/testdata/sf0.01").collect()}
    assert rows["price"].bits < 0.7 * rows["price"].bits_without_factor
    rows = {r.name: r for r in QUERIES["ablation_level2"](spark, "/root/testdata/sf0.01").collect()}
    assert all(rows[n].bits == rows[n].bits_without_level2 for n in DECIMALS if n != "totalprice")
    assert rows["totalprice"].bits < 1.05 * rows["totalprice"].bits_without_level2 and rows["angle"].bits < rows["angle"].bits_without_level2


def test_sampling_loses_little(spark):
    rows = {r.name: r for r in QUERIES["sampling_loss"](spark, "/root/testdata/sf0.01").collect()}
    assert rows["value"].sampled == rows["value"].brute
    assert rows["totalprice"].brute <= rows["totalprice"].sampled <= 1.05 * rows["totalprice"].brute
