"""Sheets of picked orders: where their lines are read, and that lines without an order still count."""

import os
from collections import Counter

from rowsense.plans import experiments
from rowsense.sources import rendered as R


def test_html_tables_scan_the_lines_once(spark, sf):
    """What follows reads the stored lines of the orders on pages, not those of all orders."""
    read = experiments.html_standard(spark, sf).inputFiles()
    assert any("picked-lines" in f for f in read) and not any(f.endswith("/lineitem.parquet") or "/lineitem.parquet/" in f for f in read)
    assert spark.table("lineitem").count() == spark.read.parquet(f"{sf}/lineitem.parquet").count()


def test_picked_orders_see_lines_without_an_order(spark, sf, tmp_path):
    """A line without a key takes the body rows of orders without lines away, also when orders are picked."""
    for n in os.listdir(sf):
        if n != "lineitem.parquet":
            os.symlink(f"{sf}/{n}", tmp_path / n)
    lines = spark.read.parquet(f"{sf}/lineitem.parquet").where("l_orderkey % 5 <> 0")
    rest = lines.limit(1).selectExpr("cast(null as bigint) as l_orderkey", *[c for c in lines.columns if c != "l_orderkey"])
    found = []
    for given in (lines, lines.unionByName(rest)):
        given.write.mode("overwrite").parquet(f"{tmp_path}/lineitem.parquet")
        spark.catalog.refreshByPath(str(tmp_path))
        some = Counter(map(tuple, R.sheet_rows(spark, str(tmp_path), lambda o: o.where("o_orderkey < 60")).collect()))
        assert some == Counter(map(tuple, R.sheet_rows(spark, str(tmp_path)).where("table_id < 60").collect()))
        found.append(sum(some.values()))
    assert found[1] < found[0]
