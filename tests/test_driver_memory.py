"""Queries over rendered grids: no table of keys is built on the driver, whatever the size of the tables."""

import re

import pytest

from rowsense.plans import catalogue, experiments

SF = "/root/testdata/sf0.001"
#: Queries that failed by driver memory at 1 GB. One that trains while it is planned is held by the cells it trains on.
NAMES = ["pattern_top_sheets", "simple_share", "relational_rule", "metrics_confusion", "metrics_prf", "metrics_rowacc", "data_only", "metrics_topconf", "corpus_stats", "bin_occupancy", "cell_attr_counts", "record_values", "schema_tables", "denormalised", "crossval_html", "encoding_sparsity", "logbin_sheets", "html_roundtrip"]
TRAINED = {"crossval_html": experiments.html_standard}


@pytest.mark.parametrize("name", NAMES)
def test_no_table_is_broadcast(spark, name):
    """A join that insists on a broadcast shows without a threshold; one chosen for the size of a file shows with it."""
    key, query = "spark.sql.autoBroadcastJoinThreshold", TRAINED.get(name) or catalogue.queries()[name]
    plan = lambda: query(spark, SF)._jdf.queryExecution().sparkPlan().toString()
    assert not re.search(r"BroadcastHashJoin \[.*(c_custkey|p_partkey)", plan())
    small = spark.conf.get(key)
    spark.conf.set(key, "-1")
    try:
        assert "BroadcastHashJoin" not in plan()
    finally:
        spark.conf.set(key, small)
