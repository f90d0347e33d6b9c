"""Registered queries against their SQL on the smallest tables."""

import pytest

from warpscan import registry

FAST = ["warp_band_pairs", "lb_swapped", "lb_block", "portion_plan", "block_halo", "best_exhaustive", "best_portioned_rounds", "best_split_a50", "best_queued_exchange_contrib", "best_banded_queued", "best_ties_all", "best_topk_exclusion", "local_best", "best_per_type", "best_multi_query", "stage_counts_private", "stage_counts_rounds", "staleness_waste", "series_orders_filled", "match_asof_order", "match_overlap", "stats_cube", "events_sessions"]


def test_every_query_has_sql_but_for_one():
    assert set(registry.QUERIES) - set(registry.ORACLES) == {"queue_stats"}


@pytest.mark.parametrize("name", FAST)
def test_against_sql(spark, sf, duck, name):
    df = registry.QUERIES[name](spark, sf)
    cols = sorted(df.columns)
    rows = [tuple(r) for r in df.select(*cols).collect()]
    got = duck.sql(registry.ORACLES[name])
    at = [got.columns.index(c) for c in cols]
    want = [tuple(r[i] for i in at) for r in got.fetchall()]
    order = lambda r: tuple((v is None, str(v)) for v in r)
    assert sorted(rows, key=order) == sorted(want, key=order)


@pytest.mark.parametrize("name", ["queue_capacity", "scaled_runtime", "peak_total"])
def test_figures_come_from_a_table(spark, sf, duck, name):
    assert registry.QUERIES[name](spark, sf).inputFiles()
    test_against_sql(spark, sf, duck, name)
