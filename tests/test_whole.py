"""Queries over all rows of tables longer than any block."""

import pytest

from .compare import compare, duck

SF = "/root/testdata/sf0.01"
KEYS = "pyramid_detail pyramid_order pyramid_detail_sql order_codes_2bit order_codes_1bit sink_roundtrip join_broadcast_ids join_interval merged_ranges".split()


@pytest.fixture(scope="module")
def con():
    return duck(SF)


@pytest.mark.parametrize("key", KEYS)
def test_equals_oracle(spark, con, key):
    from series_pyramid import catalogue

    assert compare(spark, con, key, SF, catalogue.QUERIES, catalogue.ORACLES).startswith("equal")


def test_all_rows(spark):
    from series_pyramid import catalogue

    n = spark.read.parquet(f"{SF}/events.parquet").count()
    assert n > 8192
    count = lambda key: catalogue.QUERIES[key](spark, SF).count()
    assert count("order_codes_2bit") == count("pyramid_order") == (n + 1) // 2
    assert count("sink_roundtrip") == 4 * n and count("join_interval") == n
