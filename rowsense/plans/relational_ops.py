"""Relational operators around the methods, each on given tables with an exact oracle."""

from __future__ import annotations

from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..common import table as T
from ..functions.cells import log_bin


def _asof(s, d):
    """The last purchase of a user before each error: union, then the last non-null along time."""
    e = T(s, d, "events").select("user_id", "ts", "event_id", "event_type")
    w = W.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(W.unboundedPreceding, -1)
    last = F.last(F.when(F.col("event_type") == "purchase", F.col("event_id")), ignorenulls=True).over(w)
    return e.withColumn("purchase_id", last).where("event_type = 'error'").select("event_id", "purchase_id")


def _sql_udf(s, d):
    s.sql("create or replace temporary function log_bin(c int, r int) returns string return case when r = 0 then '0,-1' else concat(case when c = 0 then '0' when c = r then '0-' when 2 * c <= r then cast(length(bin(c)) as string) else concat(length(bin(r - c)), '-') end, ',', length(bin(r)) - 1) end")
    T(s, d, "part").createOrReplaceTempView("part")
    return s.sql("select p_size as c, log_bin(p_size, 50) as bin, count(*) as n from part group by 1, 2")


def _arrow_udf(s, d):
    """The same bins by an Arrow-batched function; must agree with the native expression."""

    def bins(c):
        one = lambda x: ("0" if x == 0 else "0-" if x == 50 else str(int(x).bit_length()) if 2 * x <= 50 else f"{(50 - int(x)).bit_length()}-") + ",5"
        return c.map(one)

    import pandas as pd

    bins.__annotations__ = {"c": pd.Series, "return": pd.Series}
    binned = F.pandas_udf(bins, "string")
    return T(s, d, "part").select(F.col("p_size").alias("c"), binned("p_size").alias("bin")).groupBy("c", "bin").agg(F.count("*").alias("n"))


ASOF = "select e.event_id, (select p.event_id from events p where p.user_id = e.user_id and p.event_type = 'purchase' and p.ts < e.ts order by p.ts desc limit 1) as purchase_id from events e where e.event_type = 'error'"
BIN50 = "select p_size as c, case when p_size = 0 then '0' when p_size = 50 then '0-' when 2 * p_size <= 50 then cast(cast(floor(log2(p_size)) as int) + 1 as varchar) else cast(cast(floor(log2(50 - p_size)) as int) + 1 as varchar) || '-' end || ',5' as bin, count(*) as n from part group by 1, 2"
_q = {}


def _op(name, sql):
    def keep(f):
        _q[name] = (f, sql)
        return f

    return keep


_count = lambda: F.count("*").alias("n")
_op("op_join_broadcast", "select r_name, n_name, count(*) as n from customer join nation on n_nationkey = c_nationkey join region on r_regionkey = n_regionkey group by 1, 2")(
    lambda s, d: T(s, d, "customer").join(F.broadcast(T(s, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(T(s, d, "region")), F.col("n_regionkey") == F.col("r_regionkey")).groupBy("r_name", "n_name").agg(_count())
)
for _hint, _name in (("merge", "op_join_sortmerge"), ("shuffle_hash", "op_join_shufflehash")):
    _op(_name, "select o_orderpriority, count(*) as n, sum(l_quantity) as q from lineitem join orders on o_orderkey = l_orderkey group by 1")(
        lambda s, d, h=_hint: T(s, d, "lineitem").join(T(s, d, "orders").hint(h), F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_orderpriority").agg(_count(), F.sum("l_quantity").alias("q"))
    )
_op("op_join_left_outer", "select count(*) as n, count(l_orderkey) as matched from orders left join lineitem on o_orderkey = l_orderkey")(lambda s, d: T(s, d, "orders").join(T(s, d, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey"), "left").agg(_count(), F.count("l_orderkey").alias("matched")))
_op("op_join_full_outer", "select count(*) as n, count(a.k) as a, count(b.k) as b from (select distinct o_custkey as k from orders where o_orderkey % 3 = 0) a full join (select distinct o_custkey as k from orders where o_orderkey % 5 = 0) b on a.k = b.k")(
    lambda s, d: (lambda o: o.where("o_orderkey % 3 = 0").select(F.col("o_custkey").alias("a")).distinct().join(o.where("o_orderkey % 5 = 0").select(F.col("o_custkey").alias("b")).distinct(), F.col("a") == F.col("b"), "full").agg(_count(), F.count("a").alias("a"), F.count("b").alias("b")))(T(s, d, "orders"))
)
_op("op_join_semi", "select count(*) as n from orders where o_orderkey in (select l_orderkey from lineitem)")(lambda s, d: T(s, d, "orders").join(T(s, d, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey"), "left_semi").agg(_count()))
_op("op_join_anti", "select o_orderkey from orders where o_orderkey not in (select l_orderkey from lineitem)")(lambda s, d: T(s, d, "orders").join(T(s, d, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey"), "left_anti").select("o_orderkey"))
_op("op_join_asof", ASOF)(_asof)
_op("op_join_theta", "select b.lo, b.hi, count(*) as n from part p join (select * from (values (1, 9), (10, 24), (25, 50)) v(lo, hi)) b on p_size >= lo and p_size <= hi group by 1, 2")(
    lambda s, d: T(s, d, "part").join(F.broadcast(s.createDataFrame([(1, 9), (10, 24), (25, 50)], "lo int, hi int")), (F.col("p_size") >= F.col("lo")) & (F.col("p_size") <= F.col("hi"))).groupBy("lo", "hi").agg(_count())
)
_op("op_join_interval", "select e.event_id, (select count(*) from events o where o.user_id = e.user_id and o.ts > e.ts - interval 1 hour and o.ts <= e.ts) as n from events e")(
    lambda s, d: T(s, d, "events").select("event_id", F.count("*").over(W.partitionBy("user_id").orderBy((F.unix_micros(F.col("ts").cast("timestamp")))).rangeBetween(-3_600_000_000 + 1, 0)).alias("n"))
)
_op("op_agg_distinct", "select l_returnflag, count(distinct l_partkey) as parts, count(distinct l_suppkey) as supps from lineitem group by 1")(lambda s, d: T(s, d, "lineitem").groupBy("l_returnflag").agg(F.count_distinct("l_partkey").alias("parts"), F.count_distinct("l_suppkey").alias("supps")))
_op("op_rollup", "select l_returnflag, l_linestatus, count(*) as n from lineitem group by rollup (l_returnflag, l_linestatus)")(lambda s, d: T(s, d, "lineitem").rollup("l_returnflag", "l_linestatus").agg(_count()))
_op("op_cube", "select l_returnflag, l_linestatus, count(*) as n from lineitem group by cube (l_returnflag, l_linestatus)")(lambda s, d: T(s, d, "lineitem").cube("l_returnflag", "l_linestatus").agg(_count()))
_op("op_pivot", "select l_returnflag, count(*) filter (l_linestatus = 'F') as f, count(*) filter (l_linestatus = 'O') as o from lineitem group by 1")(lambda s, d: T(s, d, "lineitem").groupBy("l_returnflag").pivot("l_linestatus", ["F", "O"]).count().na.fill(0).withColumnsRenamed({"F": "f", "O": "o"}))
_op("op_unpivot", "select p_partkey, 'size' as k, p_size as v from part union all select p_partkey, 'key', p_partkey from part")(lambda s, d: T(s, d, "part").select("p_partkey", F.col("p_size").cast("long").alias("size"), F.col("p_partkey").alias("key")).unpivot("p_partkey", ["size", "key"], "k", "v"))
_op("op_win_rank", "select o_orderkey, cast(rank() over (partition by o_custkey order by o_orderdate) as int) as r, cast(dense_rank() over (partition by o_custkey order by o_orderdate) as int) as dr from orders")(
    lambda s, d: T(s, d, "orders").select("o_orderkey", F.rank().over(W.partitionBy("o_custkey").orderBy("o_orderdate")).alias("r"), F.dense_rank().over(W.partitionBy("o_custkey").orderBy("o_orderdate")).alias("dr"))
)
_op("op_win_offset", "select event_id, lag(event_type) over w as before, lead(event_type) over w as after from events window w as (partition by user_id order by ts, event_id)")(
    lambda s, d: (lambda w: T(s, d, "events").select("event_id", F.lag("event_type").over(w).alias("before"), F.lead("event_type").over(w).alias("after")))(W.partitionBy("user_id").orderBy("ts", "event_id"))
)
_op("op_topk_group", "select p_brand, p_partkey from (select *, row_number() over (partition by p_brand order by p_size desc, p_partkey) as k from part) where k <= 3")(
    lambda s, d: T(s, d, "part").withColumn("k", F.row_number().over(W.partitionBy("p_brand").orderBy(F.desc("p_size"), "p_partkey"))).where("k <= 3").select("p_brand", "p_partkey")
)
_op("op_sort_limit", "select p_partkey, p_size from part order by p_size desc, p_partkey limit 10")(lambda s, d: T(s, d, "part").orderBy(F.desc("p_size"), "p_partkey").limit(10).select("p_partkey", "p_size"))
_op("op_intersect", "select n_nationkey as k from nation intersect select c_nationkey from customer")(lambda s, d: T(s, d, "nation").select(F.col("n_nationkey").alias("k")).intersect(T(s, d, "customer").select(F.col("c_nationkey").alias("k"))))
_op("op_except", "select o_custkey as k from orders except select o_custkey from orders where o_orderkey % 2 = 0")(lambda s, d: T(s, d, "orders").select(F.col("o_custkey").alias("k")).subtract(T(s, d, "orders").where("o_orderkey % 2 = 0").select(F.col("o_custkey").alias("k"))))
_op("op_dedup", "select count(*) as n, sum(length(text)) as chars from (select distinct text from documents)")(lambda s, d: T(s, d, "documents").select("text").distinct().agg(_count(), F.sum(F.length("text")).alias("chars")))
_op("op_json", "select cast(json_extract_string(props, '$.k') as bigint) as k, count(*) as n from events group by 1")(lambda s, d: T(s, d, "events").groupBy(F.get_json_object("props", "$.k").cast("bigint").alias("k")).agg(_count()))
_op("op_array", "select vec_id, cast(len(list_filter(embedding, lambda v: v > 0)) as int) as pos, round(list_max(embedding), 5) as top from embeddings")(lambda s, d: T(s, d, "embeddings").select("vec_id", F.size(F.filter("embedding", lambda v: v > 0)).alias("pos"), F.round(F.array_max("embedding"), 5).alias("top")))
_op("op_tumbling", "select date_trunc('hour', ts) as at, event_type, count(*) as n from events group by 1, 2")(lambda s, d: T(s, d, "events").groupBy(F.window("ts", "1 hour").alias("w"), "event_type").agg(_count()).select(F.col("w.start").alias("at"), "event_type", "n"))
_op("op_sql_udf", BIN50)(_sql_udf)
_op("op_arrow_udf", BIN50)(_arrow_udf)
_op("op_native_bin", BIN50)(lambda s, d: T(s, d, "part").groupBy(F.col("p_size").alias("c"), log_bin(F.col("p_size"), F.lit(50)).alias("bin")).agg(_count()))


def queries() -> dict:
    return {k: f for k, (f, _) in _q.items()}


def oracle_sql() -> dict:
    return {k: q for k, (_, q) in _q.items()}
