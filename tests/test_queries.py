"""Queries against their oracles on the smallest tables, and the plans they run by."""

import pytest

from series_pyramid.plans import columns, lineagg, series
from series_pyramid.plans.columns import View
from series_pyramid.sources.store import PyramidStore

from .compare import compare, duck

SF = "/root/testdata/sf0.001"
KEYS = "line_segments gap_links pixel_errors pyramid_detail_sparse roundtrip_multi inverse_pathsum tree_query_events tree_query_sparse view_zoom visited_nodes_events box_select_nation base_four_join base_wavelet_coeffs ssim_methods join_range_views join_asof agg_rollup win_range_frame series_lineitem_rank stream_tumbling stream_pyramid".split()


@pytest.fixture(scope="module")
def con():
    return duck(SF)


@pytest.mark.parametrize("key", KEYS)
def test_equals_oracle(spark, con, key):
    from series_pyramid import catalogue

    assert compare(spark, con, key, SF, catalogue.QUERIES, catalogue.ORACLES).startswith("equal")


def test_entry(spark):
    import __spark_entry__ as e

    assert e.entry(spark).count() > 0
    assert set(e.oracle_sql()) <= set(e.queries())


def plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_ranges_stay_native_with_one_exchange(spark):
    text = plan(lineagg.ranges(columns.place(series.events(spark, SF), [View(0, "ev", 100, 900, 50)])))
    assert text.count("Exchange ") == 1 and "Python" not in text and "Window" not in text
    assert "PushedFilters: [IsNotNull(event_id), GreaterThanOrEqual(event_id,100), LessThan(event_id,900)]" in text
    assert "ReadSchema: struct<event_id:bigint,value:double>" in text


def test_store_pushes_id_ranges(spark):
    store = PyramidStore.write(series.events(spark, SF), block=8)
    text = plan(store.select("detail", "ev", [(3, 4), (9, 9)]))
    assert "GreaterThanOrEqual(id,3)" in text and "PartitionFilters" in text and "kind" in text
    answer = store.fetch("detail", "ev", [1, 2, 3])
    assert sorted(answer) == [1, 2, 3]


def test_rank_without_one_task(spark):
    order = ["l_shipdate", "l_orderkey", "l_linenumber", "l_extendedprice", "l_quantity"]
    rows = spark.read.parquet(f"{SF}/lineitem.parquet").select(*order)
    # What is written before ranks are given is range-partitioned; after that, only the counts of the ranges are in one place.
    assert "rangepartitioning" in plan(series.dealt(rows, order, 4))
    text = plan(series.index_by(rows, order))
    assert text.count("SinglePartition") <= 1 and "row_number" not in text
