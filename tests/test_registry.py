"""Queries against their SQL twins on the smallest tables; the driver runs all of them at the next size."""

import pytest

import __spark_entry__ as entry
from conftest import DATA, same
from rankscope.plans import operators_registry, registry

CORE = ["order_profile", "restaurants", "search_log", "rank_attribute", "rank_geo", "topn_competition", "domains", "bucket_top", "dominance_pairs", "expand_by_width", "overlap_2d", "subspaces_all", "clusters_perf", "cluster_list", "productive_share", "fave_rates", "study_cube", "dense_units_all", "dense_regions"]
OPS = [n for n in operators_registry.ORACLES if n not in {"op_scan_csv", "op_scan_orc", "op_join_right", "op_join_full"}]


@pytest.mark.parametrize("name", [*CORE, *OPS])
def test_equals_sql(spark, duck, name):
    same(entry.queries()[name](spark, DATA), duck.sql(entry.oracle_sql()[name]))


def test_entry(spark):
    rows = entry.entry(spark)
    assert rows.count() > 0 and "label" in rows.columns


def test_every_oracle_has_a_query():
    assert set(entry.oracle_sql()) <= set(entry.queries())
    assert len(registry.QUERIES) > 100
