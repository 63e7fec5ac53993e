"""Further relational, window, function and workload queries on the given tables, each with an exact oracle unless it says otherwise."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..common import table as T
from ..functions import cells as C
from ..operators import crf, header
from ..operators import labels as L
from ..operators.rule_learner import Literal, Rule, RuleList
from ..sources import rendered as R
from . import structure as S

_count = lambda name: F.count("*").alias(name)
_n = lambda: _count("n")

#: Upper bounds of the length classes, a fixed table of three rows.
LENGTHS = [(0, 99, "short"), (100, 999, "middle"), (1000, 2_000_000_000, "long")]
FIXED_RULES = RuleList(header.FEATURES, "D", [Rule((Literal("share_empty", ">", 0.999),), "B"), Rule((Literal("is_first", ">", 0.5), Literal("share_number", "<=", 0.5)), "H"), Rule((Literal("share_empty", ">", 0.6),), "N")])
#: Walks over conversation turns: an optional system turn, then user and assistant in turn.
MOVES = {"0": "SU", "S": "U", "U": "A", "A": "U"}
EMITS = {x: x for x in "SUA"}


def lengths_range(s, d) -> DataFrame:
    """Class of each text by a range join with a small table of bounds."""
    texts = T(s, d, "documents").select("text").unionByName(T(s, d, "benchmark").select("text")).select(F.coalesce(F.length("text"), F.lit(0)).alias("len"))
    bounds = F.broadcast(s.createDataFrame(LENGTHS, "lo int, hi int, class string"))
    return texts.join(bounds, F.col("len").between(F.col("lo"), F.col("hi"))).groupBy("class").agg(_n())


def transitions(s, d) -> DataFrame:
    """Every pair of labels with its number of adjacent turns: a cross of the labels, the counts from one window."""
    t = S.turns(s, d).withColumn("next", F.lead("label").over(W.partitionBy("conv_id").orderBy("turn"))).where("next is not null").groupBy("label", "next").agg(_n())
    one = s.createDataFrame([(x,) for x in S.ROLES], "label string")
    grid = one.crossJoin(one.withColumnRenamed("label", "next"))
    return grid.join(t, ["label", "next"], "left").select("label", "next", F.coalesce("n", F.lit(0)).alias("n"))


def adjacent(s, d) -> DataFrame:
    """Self join of turns with their successors."""
    t = S.turns(s, d).select("conv_id", "turn", "label")
    nxt = t.select("conv_id", (F.col("turn") - 1).alias("turn"), F.col("label").alias("next"))
    return t.join(nxt, ["conv_id", "turn"]).groupBy("label", "next").agg(_n())


def approx(s, d) -> DataFrame:
    """Distinct customers exactly and by sketch; the share of error is bounded, not the value (no oracle)."""
    o = T(s, d, "orders").agg(F.approx_count_distinct("o_custkey", 0.02).alias("approx"), F.hll_sketch_estimate(F.hll_sketch_agg("o_custkey")).alias("hll"), F.count_distinct("o_custkey").alias("exact"))
    return o.select("exact", (F.abs(F.col("approx") - F.col("exact")) <= 0.1 * F.col("exact")).alias("approx_near"), (F.abs(F.col("hll") - F.col("exact")) <= 0.1 * F.col("exact")).alias("hll_near"))


def log_sum_exp(s, d) -> DataFrame:
    """Log-sum-exp of the balances by segment, as a native aggregate over shifted values."""
    c = T(s, d, "customer").select("c_mktsegment", (F.col("c_acctbal") / 1000).alias("x"))
    top = c.groupBy("c_mktsegment").agg(F.max("x").alias("m"))
    return c.join(F.broadcast(top), "c_mktsegment").groupBy("c_mktsegment").agg(F.round(F.first("m") + F.log(F.sum(F.exp(F.col("x") - F.col("m")))), 6).alias("lse"))


def line_cells(s, d) -> DataFrame:
    """Cells of text lines by a table function used laterally."""
    class Lines:
        def eval(self, text: str):
            for k, line in enumerate((text or "").split("\n")):
                if " | " in line:
                    for j, c in enumerate(line.split(" | ")):
                        yield k, j, len(c)

    s.udtf.register("line_cells", F.udtf(Lines, returnType="row_no int, col_no int, n_chars int"))
    T(s, d, "documents").where(F.contains("text", F.lit(" | "))).createOrReplaceTempView("piped_documents")
    return s.sql("select doc_id, c.row_no, c.col_no, c.n_chars from piped_documents, lateral line_cells(text) c")


def automaton_turns(s, d) -> DataFrame:
    """Bayes scores of conversation turns under the automaton of turns."""
    scores = L.bayes_scores(S.turn_feats(s, d), ["conv_id", "turn"], S.ROLES)
    return L.automaton_decode(scores, "conv_id", "turn", MOVES, EMITS, "UA", S.ROLES, "0").select("conv_id", "labels", "adheres")


AUTOMATON_SQL = f"""with recursive {S.NB_SQL.removeprefix("with ")}, w as (select conv_id, turn, max(score) filter (label = 'S') as s, max(score) filter (label = 'U') as u, max(score) filter (label = 'A') as a from sc group by 1, 2),
r as (select *, row_number() over (partition by conv_id order by turn) as k from w),
v(conv_id, k, ss, ps, su, pu, sa, pa) as (
  select conv_id, k, s, 'S', u, 'U', cast(null as hugeint), '' from r where k = 1
  union all select v.conv_id, r.k, null, '', case when ss is null and sa is null then null else greatest(coalesce(ss, sa), coalesce(sa, ss)) + r.u end,
    case when coalesce(ss >= sa, sa is null) then ps else pa end || 'U', su + r.a, pu || 'A' from v join r on r.conv_id = v.conv_id and r.k = v.k + 1),
ends as (select conv_id, max(k) as last from r group by 1)
select v.conv_id, case when sa is null or su > sa or (su = sa and pu > pa) then pu else pa end as labels, true as adheres from v join ends on ends.conv_id = v.conv_id and ends.last = v.k"""


def short_long(s, d) -> DataFrame:
    """Texts more than a standard deviation shorter or longer than the mean, over all texts."""
    n = F.length("text")
    x = R.run(s, d, "select text from benchmark union all select text from documents").where(C.kind(F.col("text")) == "text").select(n.alias("len"))
    stats = x.agg(F.avg("len").alias("mean"), F.stddev_pop("len").alias("sd"))  # one row
    return x.crossJoin(F.broadcast(stats)).agg(F.sum((F.col("len") < F.col("mean") - F.col("sd")).cast("long")).alias("short"), F.sum((F.col("len") > F.col("mean") + F.col("sd")).cast("long")).alias("long"), _n())


def page_lists(s, d) -> DataFrame:
    """Items of the navigation list of each page as rows of one cell; such grids are never relational."""
    nav = F.regexp_extract("html", "(?s)<nav>(.*?)</nav>", 1)
    items = F.regexp_extract_all(nav, F.lit("<li><a[^>]*>([^<]*)</a></li>"), 1)
    return T(s, d, "pages").select("page_id", F.posexplode(items).alias("row_no", "text"))


def type_purity(s, d) -> DataFrame:
    """Cells whose kind is the commonest of their column, with all rows and with data rows only."""
    x = S.R.sheet_cells(s, d).select("table_id", "col_no", "label", C.kind(F.col("text")).alias("kind")).where("kind <> 'empty'")
    n = x.groupBy("table_id", "col_no", "kind").agg(_count("n_all"), F.sum((F.col("label") == "D").cast("long")).alias("n_data"))
    c = n.groupBy("table_id", "col_no").agg(*[f(k).alias(f"{f.__name__}_{k}") for k in ("n_all", "n_data") for f in (F.max, F.sum)])
    return c.agg(*[F.sum(k).alias(k[4:] + ("_pure" if k.startswith("max") else "_cells")) for k in ("max_n_all", "sum_n_all", "max_n_data", "sum_n_data")])


def crf_turns_weights(s, d) -> DataFrame:
    """A field trained on all conversations: weight of each feature and label in thousandths (no oracle)."""
    seqs, vocab = S.turn_sequences(s, d)
    m = crf.fit(seqs, vocab, S.ROLES, max_iter=30)[0]
    rows = [(name, y, int(round(float(m.weights[i, j]) * 1000))) for name, i in vocab.items() for j, y in enumerate(S.ROLES)]
    return s.createDataFrame(rows, "feature string, label string, weight long")


def relational_filter(s, d) -> DataFrame:
    """The relational score against truth: threshold from the annotated documents, applied to all others (no oracle)."""
    from . import experiments as X

    f = S.sheet_features(s, d).withColumn("__a", X.in_sample())
    truth = f.groupBy("table_id", "__a").agg((F.bool_or(F.col("label") == "D") & F.bool_or(F.col("label") == "H")).alias("truth"))
    train = f.where("__a").join(truth.where("truth").select("table_id"), "table_id", "left_semi")
    vocab = crf.vocabulary(train, 2)
    model = crf.fit(crf.sequences(train, vocab, S.LABELS), vocab, S.LABELS, max_iter=15)[0]
    scored = crf.decode(crf.sequences(f, vocab, S.LABELS), {-1: model}).join(truth, "table_id")
    cut = L.score_threshold(scored.where("__a"))
    kept = L.relational(F.array_join("labels", "")) & (F.col("mean_logprob") >= F.lit(cut))
    return scored.where("not __a").groupBy("truth", kept.alias("kept")).agg(_n())


def win_range(s, d) -> DataFrame:
    w = W.partitionBy("user_id").orderBy(F.unix_micros(F.col("ts").cast("timestamp"))).rangeBetween(-86_400_000_000, 0)
    return T(s, d, "events").select("event_id", F.count("*").over(w).alias("n"))


def win_rows(s, d) -> DataFrame:
    w = W.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(W.unboundedPreceding, 0)
    return T(s, d, "events").select("event_id", F.sum((F.col("event_type") == "purchase").cast("long")).over(w).alias("grp"))


def sessions(s, d) -> DataFrame:
    e = T(s, d, "events").select("user_id", F.col("ts").cast("timestamp").alias("ts"))
    return e.groupBy("user_id", F.session_window("ts", "30 minutes").alias("w")).agg(_n()).select("user_id", F.col("w.start").alias("at"), "n")


_ROWF = f"(select table_id, row_no, label, avg(case when kind = 'number' then 1.0 else 0 end) as num, avg(case when kind = 'empty' then 1.0 else 0 end) as emp from k group by 1, 2, 3)"
_LEN_CASE = "case when len <= 99 then 'short' when len <= 999 then 'middle' else 'long' end"


#: The largest lines of each order by a lateral subquery, in text that both engines read.
LATERAL_SQL = "select o_orderkey, m.top, m.n from orders, lateral (select max(l_quantity) as top, count(*) as n from lineitem where l_orderkey = o_orderkey) m"
#: Widths of one upwards that order lines have (their quantities) by width class; the classes up to the widest come by recursion.
RECURSIVE_SQL = """with recursive q as (select cast(l_quantity as bigint) as r, count(*) as n from lineitem group by 1),
w(b, lo, hi) as (select 0, cast(1 as bigint), cast(1 as bigint) union all select b + 1, 2 * lo, 2 * hi + 1 from w where 2 * lo <= (select max(r) from q))
select b, cast(sum(n) as bigint) as n, min(r) as lo, max(r) as hi from q join w on r >= w.lo and r <= w.hi group by b"""


def _sql(s, d, text: str) -> DataFrame:
    R.views(s, d, [n for n in R.BASE if n in text])
    return s.sql(text)


def ledger_patterns(s, d) -> DataFrame:
    """Collapsed label patterns of the tall tables."""
    rows = R.run(s, d, R.LEDGER_ROWS)
    return L.sequences(rows, ["table_id"], "row_no").select(L.collapse(F.col("labels")).alias("pattern")).groupBy("pattern").agg(_n())


def table_of() -> dict:
    """name -> (query, oracle SQL or None)."""
    o = lambda s, d: T(s, d, "orders")
    e = lambda s, d: T(s, d, "events")
    li = lambda s, d: T(s, d, "lineitem")
    return {
        "op_join_range": (lengths_range, f"select {_LEN_CASE} as class, count(*) as n from (select coalesce(length(text), 0) as len from (select text from documents union all select text from benchmark)) group by 1"),
        "op_join_cross": (transitions, f"with p as (select label, lead(label) over (partition by conv_id order by turn) as next from ({R.TURNS})), l as (select unnest(['A', 'S', 'U']) as label) select a.label, b.label as next, count(p.label) as n from l a cross join l b left join p on p.label = a.label and p.next = b.label group by 1, 2"),
        "op_join_self": (adjacent, f"select a.label, b.label as next, count(*) as n from ({R.TURNS}) a join ({R.TURNS}) b on a.conv_id = b.conv_id and b.turn = a.turn + 1 group by 1, 2"),
        "op_agg_hash": (lambda s, d: li(s, d).groupBy("l_returnflag", "l_linestatus").agg(_n(), F.sum("l_quantity").alias("q"), F.max("l_shipdate").alias("last")), "select l_returnflag, l_linestatus, count(*) as n, sum(l_quantity) as q, max(l_shipdate) as last from lineitem group by 1, 2"),
        "op_agg_approx": (approx, None),
        "grid_ledgers": (lambda s, d: R.ledger_cells(s, d).select("table_id", "row_no", "col_no", "text", "bold", "align", "label"), f"select table_id, row_no, col_no, text, bold, align, label from ({R.LEDGER_CELLS})"),
        "pattern_ledgers": (ledger_patterns, f"with l as (select table_id, row_no, label, lag(label) over (partition by table_id order by row_no) as before from ({R.LEDGER_ROWS})), p as (select table_id, string_agg(label, '' order by row_no) as pattern from l where before is null or before <> label group by 1) select pattern, count(*) as n from p group by 1"),
        "op_lateral": (lambda s, d: _sql(s, d, LATERAL_SQL), LATERAL_SQL),
        "op_recursive": (lambda s, d: _sql(s, d, RECURSIVE_SQL), RECURSIVE_SQL),
        "op_variant": (
            lambda s, d: e(s, d).select("event_id", F.try_variant_get(F.try_parse_json("props"), "$.k", "bigint").alias("k")),
            "select event_id, try_cast(json_extract_string(props, '$.k') as bigint) as k from events",
        ),
        "op_listagg": (
            lambda s, d: T(s, d, "nation").groupBy("n_regionkey").agg(F.expr("listagg(n_name, '; ') within group (order by n_name)").alias("names"), F.bool_and(F.length("n_name") > 4).alias("all_long"), F.max_by("n_name", "n_nationkey").alias("last")),
            "select n_regionkey, string_agg(n_name, '; ' order by n_name) as names, bool_and(length(n_name) > 4) as all_long, max_by(n_name, n_nationkey) as last from nation group by 1",
        ),
        "op_grouping_sets": (lambda s, d: o(s, d).groupingSets([["o_orderstatus"], ["o_orderpriority"], []], "o_orderstatus", "o_orderpriority").agg(_n(), F.grouping_id().cast("long").alias("gid")), "select o_orderstatus, o_orderpriority, count(*) as n, cast(grouping(o_orderstatus, o_orderpriority) as bigint) as gid from orders group by grouping sets ((o_orderstatus), (o_orderpriority), ())"),
        "op_win_rows": (win_rows, "select event_id, cast(sum(case when event_type = 'purchase' then 1 else 0 end) over (partition by user_id order by ts, event_id rows unbounded preceding) as bigint) as grp from events"),
        "op_win_range": (win_range, "select event_id, count(*) over (partition by user_id order by ts range between interval 1 day preceding and current row) as n from events"),
        "op_win_ntile": (lambda s, d: o(s, d).select("o_orderkey", F.ntile(4).over(W.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")).alias("q")), "select o_orderkey, cast(ntile(4) over (partition by o_custkey order by o_orderdate, o_orderkey) as int) as q from orders"),
        "op_union": (lambda s, d: T(s, d, "customer").select(F.col("c_nationkey").alias("k"), F.lit("c").alias("src")).unionByName(T(s, d, "supplier").select(F.lit("s").alias("src"), F.col("s_nationkey").alias("k"))).groupBy("k", "src").agg(_n()), "select k, src, count(*) as n from (select c_nationkey as k, 'c' as src from customer union all select s_nationkey, 's' from supplier) group by 1, 2"),
        "op_string": (
            lambda s, d: T(s, d, "part").select("p_partkey", F.upper("p_name").alias("up"), F.regexp_replace("p_brand", "[^0-9]", "").alias("digits"), F.translate("p_type", "AEIOU", "aeiou").alias("tr"), F.instr("p_name", "a").cast("long").alias("at"), F.levenshtein("p_name", "p_type").cast("long").alias("lev"), F.substring_index("p_name", " ", 1).alias("head")),
            "select p_partkey, upper(p_name) as up, regexp_replace(p_brand, '[^0-9]', '', 'g') as digits, translate(p_type, 'AEIOU', 'aeiou') as tr, cast(instr(p_name, 'a') as bigint) as at, levenshtein(p_name, p_type) as lev, string_split(p_name, ' ')[1] as head from part",
        ),
        "op_date": (
            lambda s, d: o(s, d).groupBy(F.date_format("o_orderdate", "yyyy-MM").alias("m")).agg(_n(), F.min(F.datediff(F.to_date(F.lit("2010-01-01")), F.to_date("o_orderdate"))).cast("long").alias("days"), F.max(F.year(F.add_months(F.to_date("o_orderdate"), 3))).cast("long").alias("y")),
            "select strftime(o_orderdate, '%Y-%m') as m, count(*) as n, min(date_diff('day', cast(o_orderdate as date), date '2010-01-01')) as days, max(year(cast(o_orderdate as date) + interval 3 month)) as y from orders group by 1",
        ),
        "op_math": (
            lambda s, d: T(s, d, "part").select("p_partkey", F.floor(F.log2("p_size")).cast("long").alias("lg"), F.round(F.log1p("p_retailprice"), 6).alias("l1"), F.round(F.exp(F.col("p_size") / -10.0), 6).alias("ex"), F.greatest("p_size", F.lit(25)).cast("long").alias("gr"), F.shiftleft("p_size", 2).cast("long").alias("sh")),
            "select p_partkey, cast(floor(log2(p_size)) as bigint) as lg, round(ln(1 + p_retailprice), 6) as l1, round(exp(p_size / -10.0), 6) as ex, cast(greatest(p_size, 25) as bigint) as gr, cast(p_size * 4 as bigint) as sh from part",
        ),
        "op_map": (
            lambda s, d: e(s, d).groupBy("user_id", "event_type").agg(_n()).groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m")).select("user_id", F.size(F.map_filter("m", lambda k, v: v > 1)).cast("long").alias("many"), F.coalesce(F.element_at("m", "purchase"), F.lit(0)).alias("bought")),
            "select user_id, cast(count(*) filter (n > 1) as bigint) as many, coalesce(max(n) filter (event_type = 'purchase'), 0) as bought from (select user_id, event_type, count(*) as n from events group by 1, 2) group by 1",
        ),
        "op_udaf": (log_sum_exp, "select c_mktsegment, round(m + ln(sum(exp(x - m))), 6) as lse from (select c_mktsegment, c_acctbal / 1000 as x, max(c_acctbal / 1000) over (partition by c_mktsegment) as m from customer) group by c_mktsegment, m"),
        "op_udtf": (line_cells, "select doc_id, cast(i - 1 as int) as row_no, cast(j - 1 as int) as col_no, cast(length(parts[j]) as int) as n_chars from (select doc_id, i, parts, unnest(range(1, len(parts) + 1)) as j from (select doc_id, i, string_split(line, ' | ') as parts from (select doc_id, unnest(string_split(text, chr(10))) as line, unnest(range(1, len(string_split(text, chr(10))) + 1)) as i from documents) where contains(line, ' | ')))"),
        "op_sliding": (lambda s, d: e(s, d).groupBy(F.window("ts", "2 hours", "1 hour").alias("w"), "event_type").agg(_n()).select(F.col("w.start").alias("at"), "event_type", "n"), "select t as \"at\", event_type, count(*) as n from (select unnest([date_trunc('hour', ts), date_trunc('hour', ts) - interval 1 hour]) as t, event_type from events) group by 1, 2"),
        "op_session": (sessions, "select user_id, cast(min(ts) as timestamptz) as at, count(*) as n from (select *, sum(fresh) over (partition by user_id order by ts rows unbounded preceding) as g from (select user_id, ts, case when ts - lag(ts) over (partition by user_id order by ts) < interval 30 minute then 0 else 1 end as fresh from events)) group by user_id, g"),
        "short_long_cells": (short_long, f"with x as (select length(text) as len from (select text from benchmark union all select text from documents) where {S.KIND} = 'text'), s as (select avg(len) as mean, stddev_pop(len) as sd from x) select count(*) filter (len < mean - sd) as short, count(*) filter (len > mean + sd) as long, count(*) as n from x cross join s"),
        "bin_occupancy": (lambda s, d: S.profiles(s, d).groupBy(C.log_bin(F.col("c"), F.col("r")).alias("bin")).agg(F.sum("n").alias("n"), F.count_distinct("c", "r").alias("pairs")), S.ROWC + f" select {S.BIN} as bin, count(*) as n, count(distinct (c, r)) as pairs from u group by 1"),
        "page_lists_grid": (page_lists, "select page_id, cast(i - 1 as int) as row_no, items[i] as text from (select page_id, items, unnest(range(1, len(items) + 1)) as i from (select page_id, regexp_extract_all(regexp_extract(html, '(?s)<nav>(.*?)</nav>', 1), '<li><a[^>]*>([^<]*)</a></li>', 1) as items from pages))"),
        "automaton_decode": (automaton_turns, AUTOMATON_SQL),
        "crf_train_turns": (crf_turns_weights, None),
        "header_rules_predict": (
            lambda s, d: header.predict(header.row_features(R.sheet_cells(s, d)), FIXED_RULES).select("table_id", "row_no", "truth", "assigned"),
            f"with {S.KINDED} select table_id, row_no, label as truth, case when emp > 0.999 then 'B' when row_no = 0 and num <= 0.5 then 'H' when emp > 0.6 then 'N' else 'D' end as assigned from {_ROWF}",
        ),
        "type_purity": (type_purity, f"with {S.KINDED}, n as (select table_id, col_no, kind, count(*) as a, count(*) filter (label = 'D') as b from k where kind <> 'empty' group by 1, 2, 3), c as (select max(a) as ma, sum(a) as sa, max(b) as mb, sum(b) as sb from n group by table_id, col_no) select cast(sum(ma) as bigint) as n_all_pure, cast(sum(sa) as bigint) as n_all_cells, cast(sum(mb) as bigint) as n_data_pure, cast(sum(sb) as bigint) as n_data_cells from c"),
        "relational_filter": (relational_filter, None),
        "corpus_stats": (lambda s, d: R.sheet_rows(s, d).agg(F.count_distinct("doc_id").alias("docs"), F.count_distinct("table_id").alias("tables"), _count("n_rows")), f"select count(distinct doc_id) as docs, count(distinct table_id) as tables, count(*) as n_rows from ({R.SHEET_ROWS})"),
        "metrics_delta_f": (
            lambda s, d: L.delta_f(L.prf(R.sheet_rows(s, d).select("table_id", "row_no", F.col("label").alias("truth"), F.lit("D").alias("assigned"))), L.prf(S.first_row_predictions(s, d))),
            f"with {S.FIRST}, q as (select table_id, row_no, truth, 'D' as assigned from p), m as (select 'a' as m, truth, assigned from q union all select 'b', truth, assigned from p), c as (select m, cls, sum(t) as truths, sum(a) as given, sum(ok) as hit from (select m, truth as cls, 1 as t, 0 as a, case when truth = assigned then 1 else 0 end as ok from m union all select m, assigned, 0, 1, 0 from m) group by 1, 2), f as (select m, cls, round(2.0 * (hit::double / nullif(given, 0)) * (hit::double / nullif(truths, 0)) / nullif(hit::double / nullif(given, 0) + hit::double / nullif(truths, 0), 0), 6) as f1 from c) select coalesce(x.cls, y.cls) as cls, round(y.f1 - x.f1, 6) as delta from (select * from f where m = 'a') x full join (select * from f where m = 'b') y on x.cls = y.cls",
        ),
    }


def queries() -> dict:
    return {k: q for k, (q, _) in table_of().items()}


def oracle_sql() -> dict:
    return {k: o for k, (_, o) in table_of().items() if o}
