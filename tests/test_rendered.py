"""Rendered grids on the driver's side: nothing of the tables' size is broadcast, and rows stay those of the SQL text."""

import re

import pandas as pd
from pyspark.sql import functions as F

from rowsense.plans import catalogue
from rowsense.sources import rendered as R

SF = "/root/testdata/sf0.001"


def _plan(df) -> str:
    return df._jdf.queryExecution().sparkPlan().toString()


def test_grids_broadcast_no_table(spark):
    """No join insists on a broadcast, and customers and parts are not broadcast for the size of their files."""
    key, found = "spark.sql.autoBroadcastJoinThreshold", catalogue.queries()
    small = spark.conf.get(key)
    for name in ("all_data", "bin_occupancy", "grid_rows_sheets", "record_values", "html_roundtrip", "grid_ledgers"):
        assert not re.search(r"BroadcastHashJoin \[.*(c_custkey|p_partkey)", _plan(found[name](spark, SF))), name
        spark.conf.set(key, "-1")
        try:
            assert "BroadcastHashJoin" not in _plan(found[name](spark, SF)), name
        finally:
            spark.conf.set(key, small)


def test_orders_without_lines_as_by_not_in(spark, tmp_path):
    """Orders without lines, unknown customers and parts, and null keys: the same rows as by the text as it stands."""
    c = pd.DataFrame({"c_custkey": [1, 2, 3], "c_name": ["a", "b", "c"], "c_mktsegment": ["x", "y", "z"]})
    p = pd.DataFrame({"p_partkey": [1, 2], "p_name": ["p", "q"], "p_brand": ["r", "s"]})
    o = pd.DataFrame({"o_orderkey": pd.array([11, 12, 13, 24, 29, None], "Int64"), "o_custkey": [1, 2, 3, 1, 9, 2]})
    keys = {"lines": [11, 11, 24, 99], "null": [11, 11, 24, None], "none": [12], "all": [11, 12, 13, 24]}
    for case, k in keys.items():
        n = len(k)
        li = pd.DataFrame({"l_orderkey": pd.array(k, "Int64"), "l_partkey": [9 if case == "none" else 1 + i % 2 for i in range(n)], "l_suppkey": range(n), "l_linenumber": range(n)})
        li = li.assign(l_quantity=2.0, l_extendedprice=3.5, l_discount=0.0, l_tax=0.1, l_returnflag="R", l_linestatus="F", l_shipdate=pd.Timestamp("1996-01-02"))
        for name, df in (("customer", c), ("part", p), ("orders", o), ("lineitem", li)):
            (tmp_path / case).mkdir(exist_ok=True)
            df.to_parquet(tmp_path / case / f"{name}.parquet", index=False, coerce_timestamps="us")
        got = R.sheet_rows(spark, f"{tmp_path}/{case}")
        want = spark.sql(R.SHEET_ROWS)
        assert got.exceptAll(want).count() == 0 and want.exceptAll(got).count() == 0, case
        empty = got.groupBy("table_id").agg(F.bool_or(F.col("label") == "D").alias("d")).where("not d")
        assert {r[0] for r in empty.collect()} == {"lines": {12, 13}, "null": {12, 13}, "none": {11, 12, 13, 24}, "all": set()}[case]
