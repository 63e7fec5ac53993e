"""Queries over rendered grids: what their plans leave out, and that nothing is lost by it."""

import re
from collections import Counter

from pyspark.sql import functions as F

from rowsense.functions import cells as C
from rowsense.operators import labels as L
from rowsense.plans import catalogue, experiments
from rowsense.plans import structure as S
from rowsense.sources import rendered as R


def plan(df):
    return df._jdf.queryExecution().optimizedPlan().toString()


def bag(df):
    return Counter(map(tuple, df.collect()))


def test_html_roundtrip_renders_tables_of_pages_alone(spark, sf):
    assert re.search(r"Join LeftSemi, .*o_orderkey.*__page", plan(catalogue.queries()["html_roundtrip"](spark, sf)))
    assert spark.table("orders").count() == spark.read.parquet(f"{sf}/orders.parquet").count()


def test_picked_orders_have_their_own_sheets(spark, sf):
    some = R.sheet_cells(spark, sf, lambda o: o.where("o_orderkey < 60"))
    assert bag(some) == bag(R.sheet_cells(spark, sf).where("table_id < 60")) != Counter()


def test_crossval_html_takes_truth_from_rows(spark, sf):
    assert not re.search(r"Aggregate \[table_id#\d+L, row_no#\d+, doc_id#\d+L, label#\d+\]", plan(experiments.html_standard(spark, sf)))


def test_denormalised_sorts_no_other_cells(spark, sf):
    found = plan(catalogue.queries()["denormalised"](spark, sf))
    below = found[found.index("last(") :]
    assert re.search(r"\(col_no#\d+ = 1\)", below)
    assert bag(L.denormalise(R.sheet_cells(spark, sf), "col_no = 1")) == bag(L.denormalise(R.sheet_cells(spark, sf)).where("col_no = 1"))


def test_counts_without_similarity_move_no_cells(spark, sf):
    for name in ("cell_attr_counts", "bin_occupancy", "encoding_sparsity", "logbin_sheets"):
        found = plan(catalogue.queries()[name](spark, sf))
        assert "RepartitionByExpression" not in found and "collect_list" not in found, name


def test_profiles_hold_every_row(spark, sf):
    one = S.profiles(spark, sf).groupBy("label", "r", "attr", "c").agg(F.sum("n").alias("n"))
    assert bag(one) == bag(S.raw(spark, sf).groupBy("label", "r", "attr", "c").agg(F.count("*").alias("n")))


def test_kinds_with_hard_spaces(spark):
    texts = spark.createDataFrame([(" 12 ",), (" ",), ("a b",), (None,), ("2020-01-02 ",)], "text string")
    assert [r[0] for r in texts.select(C.kind(F.col("text"))).collect()] == ["number", "empty", "text", "text", "date"]
