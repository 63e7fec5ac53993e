"""Grids rendered from the star schema, as portable SQL that any engine reads alike.

A grid is a relation of cells: doc_id, table_id, row_no, col_no, n_cols, text, colspan, bold, italic,
align, label. Rules use key arithmetic and decimals only (FIXTURES.md).
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from ..common import materialise

BASE = ["region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations"]

_LINES = """
o as (select o_orderkey as k, o_custkey as cust, c_name, c_mktsegment, o_orderkey % 10 as v, cast(floor(o_orderkey / 10) as bigint) as tens,
        case cast(floor(o_orderkey / 10) as bigint) % 4 when 0 then 3 when 1 then 5 when 2 then 7 else 10 end as w
      from orders join customer on c_custkey = o_custkey),
l as (select l_orderkey as k, p_name, p_brand, l_partkey, l_suppkey, l_linenumber, cast(l_quantity as bigint) as qty, cast(l_extendedprice as decimal(12,2)) as price,
        cast(l_discount as decimal(12,2)) as disc, cast(l_tax as decimal(12,2)) as tax, cast(l_shipdate as date) as shipped, l_returnflag as flag, l_linestatus as status
      from lineitem join part on p_partkey = l_partkey),
sums as (select k, count(*) as n, sum(qty) as qty, sum(price) as price from l group by k),
"""

#: One row per grid row, with what its cells need; sec, g and the line columns give the order in the table.
SHEET_ROWS = f"""
with {_LINES}
parts as (
  select k, 0 as sec, '' as g, 0 as gi, 'T' as label, 0 as ln, 0 as pk, 0 as sk, 0 as ri from o where v in (1, 3, 6, 7, 9)
  union all select k, 1, '', 0, 'B', 0, 0, 0, 0 from o where v in (6, 9)
  union all select k, 2, '', 0, 'H', 0, 0, 0, 1 from o where k % 7 = 0
  union all select k, 3, '', 0, 'H', 0, 0, 0, 2 from o
  union all select l.k, 4, flag, 0, case when v = 4 then 'G' else 'B' end, 0, 0, 0, 0 from l join o on o.k = l.k where v in (4, 5) group by l.k, flag, v
  union all select k, 5, '', 0, 'A', 0, 0, 0, 0 from o where v in (2, 3) and k in (select k from sums)
  union all select k, 6, '', 0, 'N', 0, 0, 0, 0 from o where v in (7, 8) and k in (select k from sums)
  union all select k, 6, '', i, case when j = 0 then 'B' else 'N' end, j, 0, 0, 0 from o cross join (select 0 as i union all select 1) ii cross join (select 0 as j union all select 1) jj
            where v = 9 and i <= tens % 2 and k in (select k from sums)
  union all select k, 7, '', i, 'B', 0, 0, 0, 0 from o cross join (select 0 as i union all select 1) ii where k not in (select k from sums)),
rows0 as (
  select k, sec, g, gi, label, ln, pk, sk, ri, cast(null as string) as p_name, cast(null as string) as p_brand, cast(null as bigint) as qty, cast(null as decimal(12,2)) as price, cast(null as decimal(12,2)) as disc, cast(null as decimal(12,2)) as tax, cast(null as string) as shipped, cast(null as string) as flag, cast(null as string) as status from parts
  union all
  select l.k, 4, case when v in (4, 5) then flag else '' end, 1, 'D', l_linenumber, l_partkey, l_suppkey, 0, p_name, p_brand, qty, price, disc, tax, cast(shipped as string), flag, status from l join o on o.k = l.k)
select o.cust as doc_id, r.k as table_id, cast(row_number() over (partition by r.k order by r.sec, r.g, r.gi, r.ln, r.pk, r.sk, r.price, r.qty, r.disc, r.tax, r.shipped, r.flag, r.status, r.ri) - 1 as int) as row_no,
       o.w as n_cols, o.v, o.cust, o.c_name, o.c_mktsegment, r.label, r.ri, r.g, r.ln, r.pk, r.p_name, r.p_brand, r.qty, r.price, r.disc, r.tax, r.shipped, r.flag, r.status, s.qty as sum_qty, s.price as sum_price
from rows0 r join o on o.k = r.k left join sums s on s.k = r.k
"""

_NAMES = ["Line", "Part", "Quantity", "Brand", "Price", "Shipped", "Flag", "Discount", "Tax", "Status"]
_VALUES = ["cast(ln as string)", "p_name", "cast(qty as string)", "p_brand", "cast(price as string)", "shipped", "flag", "case when disc = 0 then '' else cast(disc as string) end", "case when tax = 0 then '' else cast(tax as string) end", "status"]
_COLS = "(" + " union all ".join(f"select {i} as col_no" for i in range(10)) + ")"
_pick = lambda values: "case col_no " + " ".join(f"when {i} then {v}" for i, v in enumerate(values)) + " end"

SHEET_CELLS = f"""
select doc_id, table_id, row_no, cast(col_no as int) as col_no, cast(n_cols as int) as n_cols, label,
  coalesce(case label
    when 'D' then {_pick(_VALUES)}
    when 'H' then case when ri = 1 then case col_no when 0 then 'Item' when 2 then 'Detail' else '' end else {_pick([f"'{n}'" for n in _NAMES])} end
    when 'T' then case when col_no = 0 then concat('Order ', cast(table_id as string)) end
    when 'G' then case when col_no = 0 then concat('Return flag ', g) end
    when 'A' then case col_no when 0 then case when cust % 4 = 0 then c_name else 'Total' end when 2 then cast(sum_qty as string) when 4 then cast(sum_price as string) end
    when 'N' then case when col_no = 0 then concat('Note: ', c_name, ', ', c_mktsegment) end
  end, '') as text,
  cast(case when label = 'H' and ri = 1 then case when col_no < 2 then 2 else n_cols - 2 end when label = 'T' and cust % 2 = 0 then n_cols else 1 end as int) as colspan,
  coalesce(label = 'H' and cust % 7 <> 0 or label = 'T' and cust % 6 <> 0 or label = 'G' and cust % 3 <> 0 or label = 'A' and cust % 3 <> 1 or label = 'D' and pk % 23 = 0, false) as bold,
  coalesce(label = 'G' and cust % 3 = 0, false) as italic,
  coalesce(label = 'A' and cust % 3 = 1, false) as underline,
  case when label = 'H' and cust % 5 <> 0 then 'center' when label in ('D', 'A') and cust % 11 <> 0 and col_no in (0, 2, 4, 7, 8) then 'right' else 'left' end as align,
  case when label = 'H' and cust % 4 = 1 then 'c0c0c0' else 'none' end as bg,
  case cust % 3 when 0 then 'arial' when 1 then 'calibri' else 'times' end as font
from (SHEET_ROWS_HERE) r cross join {_COLS} c where col_no < n_cols
""".replace("SHEET_ROWS_HERE", SHEET_ROWS)

#: Ledgers: one tall table for each customer with lines, a group for each order.
LEDGER_ROWS = f"""
with {_LINES}
c as (select cust, c_name, c_mktsegment, case cust % 4 when 0 then 3 when 1 then 5 when 2 then 7 else 10 end as w from o where k in (select k from sums) group by cust, c_name, c_mktsegment),
parts as (
  select cust, 0 as sec, cast(0 as bigint) as k, 0 as gi, 'T' as label, 0 as ri from c
  union all select cust, 1, 0, 0, 'H', 2 from c
  union all select cust, 2, k, 0, 'G', 0 from o where cust % 2 = 0 and k in (select k from sums)
  union all select cust, 2, k, 2, 'A', 0 from o where cust % 5 = 0 and k in (select k from sums)),
rows0 as (
  select cust, sec, k, gi, label, ri, 0 as ln, 0 as pk, 0 as sk, cast(null as string) as p_name, cast(null as string) as p_brand, cast(null as bigint) as qty, cast(null as decimal(12,2)) as price, cast(null as decimal(12,2)) as disc, cast(null as decimal(12,2)) as tax, cast(null as string) as shipped, cast(null as string) as flag, cast(null as string) as status from parts
  union all
  select cust, 2, l.k, 1, 'D', 0, l_linenumber, l_partkey, l_suppkey, p_name, p_brand, qty, price, disc, tax, cast(shipped as string), flag, status from l join o on o.k = l.k)
select c.cust as doc_id, 1000000000 + c.cust as table_id, cast(row_number() over (partition by c.cust order by r.sec, r.k, r.gi, r.ln, r.pk, r.sk, r.price, r.qty, r.disc, r.tax, r.shipped, r.flag, r.status) - 1 as int) as row_no,
       c.w as n_cols, c.cust, c.c_name, c.c_mktsegment, r.label, r.ri, cast(r.k as string) as g, r.ln, r.pk, r.p_name, r.p_brand, r.qty, r.price, r.disc, r.tax, r.shipped, r.flag, r.status, s.qty as sum_qty, s.price as sum_price
from rows0 r join c on c.cust = r.cust left join sums s on s.k = r.k
"""

LEDGER_CELLS = SHEET_CELLS.replace(SHEET_ROWS, LEDGER_ROWS).replace("concat('Order ', cast(table_id as string))", "concat('Ledger of ', c_name)").replace("'Return flag '", "'Order '")

#: Census of regions and nations: one document, one table.
CENSUS_ROWS = """
with c as (select n_nationkey, n_name, r_regionkey, r_name, count(c_custkey) as customers, coalesce(sum(cast(c_acctbal as decimal(12,2))), 0) as balance
           from nation join region on r_regionkey = n_regionkey left join customer on c_nationkey = n_nationkey group by n_nationkey, n_name, r_regionkey, r_name),
s as (select n_nationkey, count(s_suppkey) as suppliers from nation left join supplier on s_nationkey = n_nationkey group by n_nationkey),
cs as (select c.*, suppliers from c join s on s.n_nationkey = c.n_nationkey),
u as (
  select 0 as sec, '' as g, 0 as gi, '' as n, 'T' as label, 'Customers by nation' as t0, '' as t1, '' as t2, '' as t3
  union all select 1, '', 0, '', 'H', 'Nation', 'Customers', 'Balance', 'Suppliers'
  union all select 2, r_name, 0, '', 'G', r_name, '', '', '' from region
  union all select 2, r_name, 1, n_name, 'D', n_name, cast(customers as string), cast(balance as string), cast(suppliers as string) from cs
  union all select 2, r_name, 2, '', 'A', r_name, cast(sum(customers) as string), cast(sum(balance) as string), cast(sum(suppliers) as string) from cs group by r_name
  union all select 3, '', 0, '', 'A', 'All', cast(sum(customers) as string), cast(sum(balance) as string), cast(sum(suppliers) as string) from cs)
select cast(row_number() over (order by sec, g, gi, n) - 1 as int) as row_no, label, t0, t1, t2, t3 from u
"""

CENSUS_CELLS = f"""
select cast(0 as bigint) as doc_id, cast(-1 as bigint) as table_id, row_no, cast(col_no as int) as col_no, 4 as n_cols, label, case col_no when 0 then t0 when 1 then t1 when 2 then t2 else t3 end as text,
  1 as colspan, label in ('H', 'T', 'A', 'G') as bold, false as italic, false as underline, case when label = 'H' then 'center' when col_no > 0 then 'right' else 'left' end as align, 'none' as bg, 'arial' as font
from ({CENSUS_ROWS}) r cross join (select 0 as col_no union all select 1 union all select 2 union all select 3) c
"""

#: Lines of each brand by type, year and quarter, the 28 columns of 1995 to 2001; label D rows only carry counts.
CROSSTAB_CELLS = """
select p_brand, p_type, cast(1 + 4 * (extract(year from l_shipdate) - 1995) + extract(quarter from l_shipdate) - 1 as int) as col_no, count(*) as n
from lineitem join part on p_partkey = l_partkey where extract(year from l_shipdate) between 1995 and 2001 group by 1, 2, 3
"""

#: One tall table: a header over all order lines, numbered by range of key so that no task counts them all.
SKEW_CELLS = """
with l as (select l_orderkey, l_partkey, cast(l_quantity as bigint) as q, cast(l_extendedprice as decimal(12,2)) as p from lineitem),
n as (select l_orderkey, count(*) as c from l group by l_orderkey),
s as (select l_orderkey, 1 + coalesce(sum(c) over (partition by k order by l_orderkey rows between unbounded preceding and 1 preceding), 0) + base as first_row
      from (select n.*, floor(l_orderkey / 4096) as k from n) n join (select k as kk, coalesce(sum(c) over (order by k rows between unbounded preceding and 1 preceding), 0) as base from (select floor(l_orderkey / 4096) as k, sum(c) as c from n group by 1)) b on b.kk = n.k),
d as (select cast(first_row + row_number() over (partition by l.l_orderkey order by l_partkey, q, p) - 1 as int) as row_no, l.* from l join s on s.l_orderkey = l.l_orderkey),
t as (select 0 as row_no, 'H' as label, 'Order' as c0, 'Part' as c1, 'Quantity' as c2, 'Price' as c3 union all select row_no, 'D', cast(l_orderkey as string), cast(l_partkey as string), cast(q as string), cast(p as string) from d)
select cast(0 as bigint) as doc_id, cast(-2 as bigint) as table_id, row_no, cast(col_no as int) as col_no, label, case col_no when 0 then c0 when 1 then c1 when 2 then c2 else c3 end as text,
  label = 'H' as bold, case when label = 'H' then 'center' else 'right' end as align, 'arial' as font
from t cross join (select 0 as col_no union all select 1 union all select 2 union all select 3) x
"""

#: Conversation turns as labelled sequences.
TURNS = "select conv_id, cast(turn as int) as turn, upper(substr(role, 1, 1)) as label, text from conversations"


def views(spark: SparkSession, sf_dir: str, names: list[str] = BASE) -> None:
    for n in names:
        spark.read.parquet(f"{sf_dir}/{n}.parquet").createOrReplaceTempView(n)


#: What Spark runs in place of parts of the text, with the same rows, so that no table of keys is built on the driver. NOT IN over
#: keys that may be null is always a broadcast of every key (orders with null keys never reach a grid). Customers and parts look
#: small by their compressed files and are many times that as a hash table; they are joined where the shuffle puts them.
SHUFFLED = {
    "where k not in (select k from sums)": "where not exists (select 1 from sums where sums.k = o.k) and not exists (select 1 from l where l.k is null)",
    "select o_orderkey as k,": "select /*+ shuffle_hash(customer) */ o_orderkey as k,",
    "select l_orderkey as k, p_name,": "select /*+ shuffle_hash(part) */ l_orderkey as k, p_name,",
}


#: What picks rows by ``o_orderkey``, or what ``picked`` gives for it.
Only = Callable[[DataFrame], DataFrame] | dict[str, DataFrame]


def run(spark: SparkSession, sf_dir: str, sql: str, only: Only | None = None) -> DataFrame:
    """A rendered relation; only the tables that the text names are opened. ``only`` picks orders: a sheet is made of its own order's rows alone."""
    views(spark, sf_dir, [n for n in BASE if n in sql])
    if only:
        for n, rows in (only if isinstance(only, dict) else picked(spark, sf_dir, only)).items():
            rows.createOrReplaceTempView(n)
    for given, shuffled in SHUFFLED.items():
        sql = sql.replace(given, shuffled)
    out = spark.sql(sql)
    if only:
        views(spark, sf_dir, ["orders", "lineitem"])
    return out


def picked(spark: SparkSession, sf_dir: str, only: Callable[[DataFrame], DataFrame]) -> dict[str, DataFrame]:
    """The orders that ``only`` picks and their lines, which are stored, as the text names them many times. Lines without an order stay: one of them empties every NOT IN."""
    orders, lines = (spark.read.parquet(f"{sf_dir}/{n}.parquet") for n in ("orders", "lineitem"))
    own = only(lines.withColumnRenamed("l_orderkey", "o_orderkey")).withColumnRenamed("o_orderkey", "l_orderkey")
    return {"orders": only(orders), "lineitem": materialise(own.unionByName(lines.where("l_orderkey is null")), "picked-lines")}


def sheet_cells(spark: SparkSession, sf_dir: str, only: Only | None = None) -> DataFrame:
    return run(spark, sf_dir, SHEET_CELLS, only)


def ledger_cells(spark: SparkSession, sf_dir: str) -> DataFrame:
    return run(spark, sf_dir, LEDGER_CELLS)


def census_cells(spark: SparkSession, sf_dir: str) -> DataFrame:
    return run(spark, sf_dir, CENSUS_CELLS)


def sheet_rows(spark: SparkSession, sf_dir: str, only: Only | None = None) -> DataFrame:
    return run(spark, sf_dir, SHEET_ROWS, only)
